"""Token ids in wavelet-matrix shards: encode, write in id order, read back by access, counting and occurrence lookup.

Documents are range-partitioned and sorted by id; each task cuts its documents into shards of about `shard_tokens` ids. A
shard is one row of a Parquet file that Spark's committer writes into the shared folder: the document ids, their lengths
and one compressed wavelet matrix. Words are encoded once a process: the tokenizer drops white space and never joins what
white space parts, so a text's ids are those of its words in order.

Cases: null or empty text has the end id only. Null ids come first, equal ids are ordered by a hash of their texts. An
empty table writes no shard and returns no row. Other columns are not read.
"""

from __future__ import annotations

import json
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import byte_slices, shared_folder, small_batches
from .wavelet import WaveletMatrix

END_ID = 2
CACHE_WORDS = 900_000
_PLAIN = r"^[a-zß-öø-ÿ]+$"  # as Latin-1's lower-case letters, which NFC and lower case leave alone
_CLOSED = r"([A-Za-z0-9ß-öø-ÿ])([.,;:!?]+)([\x20\x09-\x0D]|$)"  # marks that end a word are a token run of their own


#: The normaliser and splitter for which the plain way holds: NFC, blanks, lower case; contractions, letters, digits, marks.
_SPLITTER = json.dumps(
    [
        {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]},
        {"type": "Sequence", "pretokenizers": [{"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True}, {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False}]},
    ],
    sort_keys=True,
)


class WordEncoder:
    """Ids of words by a tokenizer file, kept for words seen before; the memory is emptied when it is full.

    That holds for files with the normaliser and splitter below; with any other, whole texts go to the library. ASCII letters are lower-cased and closing marks
    parted from words at once, and words of plain letters, which the splitter leaves whole, go to the library in long lines
    by a second tokenizer with the same model that splits at spaces only; tokens that end a word part the ids again.
    """

    def __init__(self, path: str, end_id: int = END_ID):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        from tokenizers import normalizers, pre_tokenizers

        self.tokenizer, self.end_id = Tokenizer.from_file(path), end_id
        self.lines, self.closes = None, np.zeros(0, bool)
        plan = json.loads(self.tokenizer.to_str())
        suffix = plan["model"].get("end_of_word_suffix")
        if suffix and json.dumps([plan["normalizer"], plan["pre_tokenizer"]], sort_keys=True) == _SPLITTER:
            self.lines = Tokenizer.from_file(path)
            self.lines.normalizer = normalizers.Sequence([])
            self.lines.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
            self.closes = np.zeros(self.tokenizer.get_vocab_size(), bool)
            self.closes[[i for piece, i in self.tokenizer.get_vocab().items() if piece.endswith(suffix)]] = True
        self.forget()

    def forget(self) -> None:
        self.place: dict[str, int] = {}
        self.flat = np.zeros(1 << 20, np.uint32)
        self.at = np.zeros(1 << 16, np.int64)
        self.used = 0

    def _keep(self, words: list[str], flat: np.ndarray, sizes: np.ndarray) -> None:
        """Remember the ids of new words."""
        k, n, used = len(self.place), len(words), self.used + len(flat)
        if used > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros(max(len(self.flat), len(flat)), np.uint32)])
        if k + n + 1 > len(self.at):
            self.at = np.concatenate([self.at, np.zeros(max(len(self.at), n), np.int64)])
        self.flat[self.used : used] = flat
        self.at[k + 1 : k + n + 1] = self.used + np.cumsum(sizes)
        self.used = used
        self.place.update(zip(words, range(k, k + n), strict=True))

    def _learn(self, words: pa.Array) -> None:
        easy = pc.match_substring_regex(words, _PLAIN)
        plain, other = words.filter(easy).to_pylist(), words.filter(pc.invert(easy)).to_pylist()
        if plain:
            lines = [" ".join(plain[i : i + 64]) for i in range(0, len(plain), 64)]
            flat = np.concatenate([np.array(e.ids, np.uint32) for e in self.lines.encode_batch_fast(lines, add_special_tokens=False)])
            self._keep(plain, flat, np.diff(np.append(-1, np.flatnonzero(self.closes[flat]))))
        for i in range(0, len(other), 4096):
            part = other[i : i + 4096]
            ids = [e.ids for e in self.tokenizer.encode_batch_fast(part, add_special_tokens=False)]
            self._keep(part, np.array([x for y in ids for x in y], np.uint32), np.array([len(y) for y in ids], np.int64))

    def _places(self, coded: pa.Array) -> np.ndarray:
        words = coded.to_pylist()
        if len(self.place) + len(words) > max(CACHE_WORDS, len(words)):
            self.forget()
        found = np.array([-1 if at is None else at for at in map(self.place.get, words)], np.int64)
        new = np.flatnonzero(found < 0)
        if len(new):
            self._learn(coded.take(pa.array(new)))
            found[new] = [self.place[words[i]] for i in new.tolist()]
        return found

    def encode(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """All ids of the rows, each row ended by the end id, and the n+1 offsets of the rows."""
        column = column.cast(pa.large_string()).fill_null("")
        if not self.lines:  # its words may span blanks, or depend on what is around them
            rows = [np.array([*e.ids, self.end_id], np.uint32) for e in self.tokenizer.encode_batch_fast(column.to_pylist(), add_special_tokens=False)]
            return np.concatenate([np.zeros(0, np.uint32), *rows]), np.concatenate([[0], np.cumsum([len(x) for x in rows])]).astype(np.int64)
        if not pc.any(pc.match_substring(column, "<|")).as_py():  # special tokens are written so
            column = pc.ascii_lower(pc.replace_substring_regex(column, _CLOSED, r"\1 \2\3"))  # in this order: ascii_lower misreads slices
        lists = pc.ascii_split_whitespace(column)
        flat = lists.flatten()
        full = pc.greater(pc.binary_length(flat), 0).to_numpy(zero_copy_only=False)
        row = np.repeat(np.arange(len(column)), np.diff(lists.offsets.to_numpy()))[full]
        coded = flat.filter(pa.array(full)).dictionary_encode()
        places = self._places(coded.dictionary)[coded.indices.to_numpy()] if len(coded) else np.zeros(0, np.int64)
        size = self.at[places + 1] - self.at[places]
        per_row = np.bincount(row, size, len(column)).astype(np.int64) + 1
        offsets = np.concatenate([[0], np.cumsum(per_row)])
        out = np.full(offsets[-1], self.end_id, np.uint32)
        first = np.cumsum(size) - size
        source = np.repeat(self.at[places] - first, size) + np.arange(size.sum())
        out[np.arange(size.sum()) + np.repeat(row, size)] = self.flat[source]
        return out, offsets


_encoders: dict[tuple, WordEncoder] = {}


def encoder(path: str, end_id: int) -> WordEncoder:
    if (path, end_id) not in _encoders:
        _encoders[path, end_id] = WordEncoder(path, end_id)
    return _encoders[path, end_id]


def write_shards(docs: DataFrame, tokenizer: str, folder: str, end_id: int = END_ID, shard_tokens: int = 1 << 20) -> None:
    """Encode docs (doc_id, text) and write shards in ascending id order."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def shards(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, part = encoder(tokenizer, end_id), TaskContext.get().partitionId()
        ids, names, sizes, held, number, before = [], [], [], 0, 0, 0

        def close() -> pa.RecordBatch:
            nonlocal ids, names, sizes, held, number, before
            flat = np.concatenate(ids)
            wide = flat.astype(np.uint16) if flat.max() < 1 << 16 else flat
            lengths = np.concatenate(sizes)
            row = {
                "part": pa.array([part], pa.int32()), "number": pa.array([number], pa.int32()), "before": pa.array([before], pa.int64()), "n_tokens": pa.array([len(flat)], pa.int64()),
                "ids": pa.array([pa.concat_arrays(names).to_pylist()], pa.list_(names[0].type)), "lengths": pa.array([lengths.tolist()], pa.list_(pa.int64())), "matrix": pa.array([WaveletMatrix.build(wide).to_bytes()], pa.binary()),
            }
            number, before = number + 1, before + len(flat)
            ids, names, sizes, held = [], [], [], 0
            return pa.RecordBatch.from_pydict(row)

        for whole in batches:
            for batch in byte_slices(whole, limit=10 << 20):
                flat, offsets = coder.encode(batch.column("text"))
                ids.append(flat)
                names.append(batch.column("doc_id"))
                sizes.append(np.diff(offsets))
                held += len(flat)
                if held >= shard_tokens:
                    yield close()
        if held:
            yield close()

    source = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    ordered = source.repartitionByRange("doc_id").sortWithinPartitions("doc_id", F.xxhash64("text"))
    ordered.mapInArrow(shards, f"part int, number int, before long, n_tokens long, ids array<{kind}>, lengths array<bigint>, matrix binary").write.parquet(folder)


def _part_starts(spark: SparkSession, folder: str) -> dict[int, int]:
    """Ids before each writing task: one number a task, as for a distributed row index."""
    sums = spark.read.parquet(folder).groupBy("part").agg(F.sum("n_tokens").alias("n")).orderBy("part").collect()
    starts, total = {}, 0
    for r in sums:
        starts[r["part"]] = total
        total += r["n"]
    return starts


def read_documents(spark: SparkSession, folder: str) -> DataFrame:
    """doc_id, start, n_tokens and ids_crc32 of every document, decoded from the shards."""
    starts = _part_starts(spark, folder)
    shards = spark.read.parquet(folder)
    kind = shards.schema["ids"].dataType.elementType.simpleString()

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                one = batch.slice(i, 1)
                lengths = one.column("lengths").flatten().to_numpy()
                ids = WaveletMatrix.from_bytes(one.column("matrix")[0].as_py()).decode().astype("<u4")
                edges = np.concatenate([[0], np.cumsum(lengths)])
                view = memoryview(ids.tobytes())
                crc = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True)]
                first = starts[one.column("part")[0].as_py()] + one.column("before")[0].as_py()
                yield pa.RecordBatch.from_pydict({"doc_id": one.column("ids").flatten(), "start": pa.array(first + edges[:-1]), "n_tokens": pa.array(lengths), "ids_crc32": pa.array(crc, pa.int64())})

    return shards.mapInArrow(decode, f"doc_id {kind}, start long, n_tokens long, ids_crc32 long")


def token_counts(spark: SparkSession, folder: str, tokens: list[int]) -> DataFrame:
    """Occurrences of each token in each shard, by rank on the bit planes."""
    wanted = [int(t) for t in tokens]

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, number, blob in zip(*(batch.column(c).to_pylist() for c in ("part", "number", "matrix")), strict=True):
                m = WaveletMatrix.from_bytes(blob)
                yield pa.RecordBatch.from_pydict({"part": pa.array([part] * len(wanted), pa.int32()), "number": pa.array([number] * len(wanted), pa.int32()), "token": pa.array(wanted, pa.int64()), "n": pa.array([m.count(t) for t in wanted], pa.int64())})

    return spark.read.parquet(folder).mapInArrow(count, "part int, number int, token long, n long")


def token_positions(spark: SparkSession, folder: str, token: int) -> DataFrame:
    """Global positions of a token, by select on the bit planes."""
    starts = _part_starts(spark, folder)

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part, before, blob in zip(*(batch.column(c).to_pylist() for c in ("part", "before", "matrix")), strict=True):
                yield pa.RecordBatch.from_pydict({"position": pa.array(WaveletMatrix.from_bytes(blob).locate(int(token)) + starts[part] + before, pa.int64())})

    return spark.read.parquet(folder).mapInArrow(find, "position long")


def encode_and_read(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Write the shards to a new shared folder and return what is read back from them."""
    folder = shared_folder(docs.sparkSession)
    write_shards(docs, tokenizer, folder)
    return read_documents(docs.sparkSession, folder)
