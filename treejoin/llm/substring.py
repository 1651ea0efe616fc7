"""Substring deduplication with one compressed FM-index per shard.

A window is `width` consecutive words of one document. A word goes if a window that covers it also starts in a document
with a smaller id; windows are judged on the input.

1. Each document is reduced to its word count, a 128-bit digest of its word sequence and the distinct minimizers of its
   windows (the smallest hash of GRAM consecutive words in a window). Copies by digest are represented by their smallest id.
2. A minimizer that only one representative has can't lie in a shared window. The others are sent back to the documents
   that have them, which cut themselves into runs of consecutive windows with one minimizer. Equal windows have equal
   minimizers, so shards made by minimizer can be searched alone.
3. Equal runs are one, with their smallest id; a task sends a run once. A shard's task builds an FM-index over its distinct
   runs (suffix order, BWT in a wavelet matrix, and the border bits of suffix classes with equal first `width` words) and
   streams the runs backwards through it; matching statistics capped at `width` give, for each window, its class and so
   the smallest id that has it.
4. Intervals go back to the places of their runs, and from there to the documents, which drop the covered words.

A minimizer that over `hot` representatives have (a passage of a large part of the corpus) would make a large shard. It is
split by windows: those of its windows that two documents have, by a 64-bit hash, are runs and shards of their own. They go
the same way; only what can't match is left out before.

Cases: null or empty texts have no words and keep none. Texts shorter than a window stay whole. Rows with equal ids don't
remove each other's words; a row with a null id neither removes words nor loses any. Repeated rows are judged alike. Words
longer than memory pages are fine, they are only hashed. An empty table gives an empty result. Other columns aren't read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, byte_slices, checkpoint, small_batches, windows_hash
from .wavelet import WaveletMatrix

WIDTH, GRAM = 50, 12
SHARD_SYMBOLS = 600_000
HOT = 2_000
_FAR = np.iinfo(np.int64).max


def sliding_min(x: np.ndarray, k: int) -> np.ndarray:
    """Minimum of every k consecutive values."""
    have = 1
    while have < k:
        step = min(have, k - have)
        x = np.minimum(x[: len(x) - step], x[step:])
        have += step
    return x


def minimizers(hashes: np.ndarray, first: np.ndarray, width: int = WIDTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray]:
    """For every window that lies in one row: its first word and its minimizer."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    grams = windows_hash(hashes, gram)
    least = sliding_min(grams, width - gram + 1)
    end = np.repeat(first[1:], np.diff(first))
    at = np.flatnonzero(np.arange(n) + width <= end[:n])
    return at, least[at]


class FMIndex:
    """FM-index over word sequences with ids: BWT in a wavelet matrix, class borders at `width`, smallest id of a class."""

    def __init__(self, sequences: list[np.ndarray], ids: np.ndarray, width: int = WIDTH):
        self.width = width
        sizes = np.array([len(s) for s in sequences])
        flat = np.concatenate(sequences)
        self.alphabet, code = np.unique(flat, return_inverse=True)
        count, n = len(sequences), len(flat) + len(sequences)
        ends = np.cumsum(sizes + 1) - 1  # a separator ends each sequence
        body = np.ones(n, bool)
        body[ends] = False
        rank = np.empty(n, np.int64)  # separators are distinct and come first, so no match spans one
        rank[ends], rank[body] = np.arange(count), code + count
        owner = np.repeat(np.arange(count), sizes + 1)
        symbol = np.zeros(n, np.int64)
        symbol[body] = code + 1
        done, classes = 1, None
        while True:
            if done < width <= 2 * done:
                classes = self._pair(rank, width - done)
            key = self._pair(rank, done)
            order = np.argsort(key, kind="stable")
            new = np.concatenate([[0], np.cumsum(np.diff(key[order]) != 0)])
            rank = np.empty(n, np.int64)
            rank[order] = new
            done *= 2
            if new[-1] == n - 1 and classes is not None:
                break
        self.row_of = rank  # the suffix row of each text position
        border = np.concatenate([[True], np.diff(classes[order]) != 0])
        self.class_start = np.flatnonzero(border)
        self.class_of = np.cumsum(border) - 1
        self.class_end = np.append(self.class_start[1:], n)
        self.least = np.minimum.reduceat(ids[owner[order]], self.class_start)
        bwt = symbol[order - 1]
        self.before = np.concatenate([[0], np.cumsum(np.bincount(symbol, minlength=len(self.alphabet) + 1))])
        self.matrix = WaveletMatrix.build(bwt.astype(np.uint32))
        self.block = self.matrix.starts(np.arange(len(self.alphabet) + 1))
        self.n = n

    @staticmethod
    def _pair(rank: np.ndarray, shift: int) -> np.ndarray:
        tail = np.zeros(len(rank), np.int64)
        if shift < len(rank):
            tail[: len(rank) - shift] = rank[shift:] + 1
        return rank * (len(rank) * 2 + 2) + tail

    def _extend(self, lo: np.ndarray, hi: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Backward step: the rows of suffixes that start with c and go on as the rows lo to hi do."""
        both = self.matrix._down(np.concatenate([c, c]), np.concatenate([lo, hi])) - np.concatenate([self.block[c]] * 2)
        base = self.before[c]
        return base + both[: len(c)], base + both[len(c) :]

    def least_ids(self, sequences: list[np.ndarray]) -> list[np.ndarray]:
        """For each window of each sequence, the smallest id that has the window; _FAR if none has it.

        Lanes run side by side from right to left. A lane's match is cut to `width` words by widening its rows to their
        class; where no row continues a match, the lane drops the match's last word and starts again from there.
        """
        sizes = np.array([len(s) for s in sequences])
        first = np.cumsum(sizes) - sizes
        flat = np.concatenate(sequences) if sequences else np.zeros(0, np.uint64)
        code = np.minimum(np.searchsorted(self.alphabet, flat), max(len(self.alphabet) - 1, 0))
        code = np.where(self.alphabet[code] == flat, code + 1, 0)
        out = np.full(len(flat), _FAR)
        lane = np.flatnonzero(sizes >= self.width)
        at, size = sizes[lane] - 1, np.zeros(len(lane), np.int64)
        lo, hi = np.zeros(len(lane), np.int64), np.full(len(lane), self.n)
        while len(lane):
            c = code[first[lane] + at]
            new_lo, new_hi = self._extend(lo, hi, c)
            good = (c > 0) & (new_lo < new_hi)
            # where no row goes on, the match at + 1 .. at + size loses its last word and is sought again from there
            again = np.where(~good & (c > 0), at + size - 1, at - 1)
            size = np.where(good, size + 1, 0)
            full = size >= self.width
            rows = self.class_of[new_lo[full]]
            out[first[lane[full]] + at[full]] = self.least[rows]
            lo, hi = np.where(good, new_lo, 0), np.where(good, new_hi, self.n)
            lo[full], hi[full] = self.class_start[rows], self.class_end[rows]
            size, at = np.minimum(size, self.width), again
            go = at >= 0
            lane, at, size, lo, hi = lane[go], at[go], size[go], lo[go], hi[go]
        return [out[a : a + max(0, k - self.width + 1)] for a, k in zip(first.tolist(), sizes.tolist(), strict=True)]


def _profile(docs: DataFrame, width: int, gram: int) -> DataFrame:
    """doc_id, th, n_words, sha (of the words joined by one space), digest and grams (minimizers, runs of one collapsed)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                w = Words(batch.column("text"))
                row = w.row_of_word()
                at, least = minimizers(w.hash, w.first, width, gram)
                new = np.ones(len(at), bool)
                new[1:] = (least[1:] != least[:-1]) | (row[at[1:]] != row[at[:-1]])
                edges = np.searchsorted(row[at[new]], np.arange(w.rows + 1))
                digest = [hashlib.blake2b(w.hash[a:b].tobytes(), digest_size=16).digest() for a, b in zip(w.first[:-1].tolist(), w.first[1:].tolist(), strict=True)]
                raw = w.raw.tobytes()
                sha = [hashlib.sha256(b" ".join(raw[a:b].split())).hexdigest() for a, b in zip(w.offsets[:-1].tolist(), w.offsets[1:].tolist(), strict=True)]
                grams = pa.ListArray.from_arrays(pa.array(edges, pa.int32()), pa.array(least[new].view(np.int64)))
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "th": batch.column("th"), "n_words": pa.array(np.diff(w.first)), "sha": pa.array(sha, pa.string()), "digest": pa.array(digest, pa.binary()), "grams": grams})

    return docs.mapInArrow(run, "doc_id long, th long, n_words long, sha string, digest binary, grams array<bigint>")


def _runs(texts: DataFrame, width: int, gram: int, with_words: bool) -> DataFrame:
    """Runs of consecutive windows whose minimizer is in the row's `cold` list, and single windows whose hash is in its `wide` list.

    (g, digest, doc_id, and words or th, start): the minimizer or the window's hash, a digest of the words, and where they
    stand. With words a task sends a run once, and again only for a smaller id.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sent: dict[bytes, int] = {}
        for whole in batches:
            for batch in byte_slices(whole):
                w = Words(batch.column("text"))
                row = w.row_of_word()
                cold, wide = (np.unique(batch.column(c).flatten().to_numpy()).view(np.uint64) for c in ("cold", "wide"))
                at, least = minimizers(w.hash, w.first, width, gram)
                keep, key = np.isin(least, cold), least
                if len(wide):
                    h = windows_hash(w.hash, width)[at]
                    alone = ~keep & np.isin(h, wide)
                    keep, key = keep | alone, np.where(alone, h, least)
                at, key = at[keep], key[keep]
                if not len(at):
                    continue
                new = np.ones(len(at), bool)
                new[1:] = (key[1:] != key[:-1]) | (np.diff(at) != 1) | (row[at[1:]] != row[at[:-1]])
                start = np.flatnonzero(new)
                a, b = at[start], at[np.append(start[1:], len(at)) - 1] + width
                raw = w.hash.tobytes()
                words = [raw[8 * x : 8 * y] for x, y in zip(a.tolist(), b.tolist(), strict=True)]
                digest = [hashlib.blake2b(x, digest_size=16).digest() for x in words]
                if with_words:
                    keep = []
                    for i, (x, d) in enumerate(zip(digest, batch.column("doc_id").take(pa.array(row[a])).to_pylist(), strict=True)):
                        if d < sent.get(x, _FAR):
                            sent[x] = d
                            keep.append(i)
                    start, a, words, digest = start[keep], a[keep], [words[i] for i in keep], [digest[i] for i in keep]
                take = pa.array(row[a])
                out = {"g": pa.array(key[start].view(np.int64)), "digest": pa.array(digest, pa.binary()), "doc_id": batch.column("doc_id").take(take)}
                if with_words:
                    out["words"] = pa.array(words, pa.binary())
                else:
                    out |= {"th": batch.column("th").take(take), "start": pa.array((a - w.first[row[a]]).astype(np.int64))}
                yield pa.RecordBatch.from_pydict(out)

    return texts.select("doc_id", "th", "text", "cold", "wide").mapInArrow(run, "g long, digest binary, doc_id long, " + ("words binary" if with_words else "th long, start long"))


FOUND = "digest binary, found array<struct<i:bigint,j:bigint,least:bigint>>"


def search_shards(runs: DataFrame, width: int, shard_symbols: int = SHARD_SYMBOLS) -> DataFrame:
    """For runs (g, digest, doc_id, words) the smallest id of each window, as stretches (i, j, least) of windows, by digest.

    A shard's FM-index is built in its task and searched there; runs of one g are never parted.
    """

    def search(rows: list[tuple]) -> pa.RecordBatch:
        sequences = [np.frombuffer(r[2], np.uint64) for r in rows]
        found = []
        for x in FMIndex(sequences, np.array([r[1] for r in rows], np.int64), width).least_ids(sequences):
            edge = np.flatnonzero(np.diff(x)) + 1
            i, j = np.concatenate([[0], edge]), np.append(edge, len(x))
            found.append([{"i": a, "j": b, "least": v} for a, b, v in zip(i.tolist(), j.tolist(), x[i].tolist(), strict=True)])
        kind = pa.list_(pa.struct({"i": pa.int64(), "j": pa.int64(), "least": pa.int64()}))
        return pa.RecordBatch.from_pydict({"digest": pa.array([r[0] for r in rows], pa.binary()), "found": pa.array(found, kind)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, symbols, last = [], 0, None
        for batch in batches:
            for g, *row in zip(*(batch.column(c).to_pylist() for c in ("g", "digest", "doc_id", "words")), strict=True):
                if held and held[-1][0] == row[0]:
                    continue  # the same run with a larger id
                if symbols >= shard_symbols and g != last:
                    yield search(held)
                    held, symbols = [], 0
                held.append(tuple(row))
                symbols += len(row[2]) // 8
                last = g
        if held:
            yield search(held)

    return runs.repartition("g").sortWithinPartitions("g", "digest", "doc_id").mapInArrow(run, FOUND)


def _hot_windows(texts: DataFrame, width: int, gram: int) -> DataFrame:
    """Every window whose minimizer is in the row's `hot` list: (h, doc_id, th)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                w = Words(batch.column("text"))
                row = w.row_of_word()
                known = np.unique(batch.column("hot").flatten().to_numpy()).view(np.uint64)
                at, least = minimizers(w.hash, w.first, width, gram)
                at = at[np.isin(least, known)]
                if len(at):
                    take = pa.array(row[at])
                    yield pa.RecordBatch.from_pydict({"h": pa.array(windows_hash(w.hash, width)[at].view(np.int64)), "doc_id": batch.column("doc_id").take(take), "th": batch.column("th").take(take)})

    return texts.where(F.size("hot") > 0).select("doc_id", "th", "text", "hot").mapInArrow(run, "h long, doc_id long, th long")


def find_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, hot: int = HOT) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """(texts, profile, chosen, marks).

    texts: docs as (doc_id, th, text). profile: (doc_id, th, n_words, sha) of every row. chosen: the texts that may lose
    words, but for copies. marks: for each (doc_id, th) the word intervals to remove; `every` for all.
    """
    small_batches(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    every = checkpoint(_profile(texts, width, gram))
    profile = every.where(F.col("doc_id").isNotNull() & (F.col("n_words") >= width))
    reps = profile.groupBy("digest").agg(F.min("doc_id").alias("rep"))
    named = profile.join(reps, "digest")
    copies = named.where(F.col("doc_id") > F.col("rep")).select("doc_id", "th")
    grams = named.where(F.col("doc_id") == F.col("rep")).select("doc_id", "th", F.explode(F.array_distinct("grams")).alias("g"))
    shared = grams.groupBy("g").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b"), F.count(F.lit(1)).alias("n")).where(F.col("a") < F.col("b"))
    wanted = grams.join(shared, "g").groupBy("doc_id", "th").agg(F.collect_list(F.when(F.col("n") <= hot, F.col("g"))).alias("cold"), F.collect_list(F.when(F.col("n") > hot, F.col("g"))).alias("hot"))
    chosen = checkpoint(texts.join(wanted.hint("shuffle_hash"), ["doc_id", "th"]).select("doc_id", "th", "text", "cold", "hot"))
    windows = _hot_windows(chosen, width, gram)
    twice = windows.groupBy("h").agg(F.min("doc_id").alias("a"), F.max("doc_id").alias("b")).where(F.col("a") < F.col("b")).select("h")
    wide = windows.join(twice, "h").groupBy("doc_id", "th").agg(F.collect_set("h").alias("wide"))
    ready = chosen.join(wide, ["doc_id", "th"], "left").withColumn("wide", F.coalesce("wide", F.array().cast("array<bigint>")))
    places = _runs(ready, width, gram, False).drop("g").join(search_shards(_runs(ready, width, gram, True), width), "digest")
    late = F.filter("found", lambda x: x["least"] < F.col("doc_id"))
    marks = places.select("doc_id", "th", F.transform(late, lambda x: F.struct((F.col("start") + x["i"]).alias("s"), (F.col("start") + x["j"] - 1 + width).alias("e"))).alias("spans")).where(F.size("spans") > 0)
    by_doc = marks.groupBy("doc_id", "th").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.lit(False).alias("every"))
    none = F.array().cast("array<struct<s:bigint,e:bigint>>")
    return texts, every.select("doc_id", "th", "n_words", "sha"), chosen.select("doc_id", "th", "text"), by_doc.unionByName(copies.distinct().select("doc_id", "th", none.alias("spans"), F.lit(True).alias("every")))


def _cut(joined: DataFrame, with_text: bool) -> DataFrame:
    """(doc_id, th, n_words, n_removed, kept_sha256[, text]) of rows (doc_id, th, text, spans, every)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_words, n_removed, sha, kept_texts = [], [], [], []
            for text, spans, every in zip(*(batch.column(c) for c in ("text", "spans", "every")), strict=True):
                words = text.as_py().encode().split()
                kept = [] if every.as_py() else words
                if spans.is_valid and len(spans):
                    flag = np.zeros(len(words) + 1, np.int32)
                    for x in spans.as_py():
                        flag[x["s"]] += 1
                        flag[x["e"]] -= 1
                    kept = [words[i] for i in np.flatnonzero(np.cumsum(flag[:-1]) == 0).tolist()]
                n_words.append(len(words))
                n_removed.append(len(words) - len(kept))
                body = b" ".join(kept)
                sha.append(hashlib.sha256(body).hexdigest())
                kept_texts.append(body.decode() if with_text else None)
            out = {"doc_id": batch.column("doc_id"), "th": batch.column("th"), "n_words": pa.array(n_words, pa.int64()), "n_removed": pa.array(n_removed, pa.int64()), "kept_sha256": pa.array(sha, pa.string())}
            yield pa.RecordBatch.from_pydict(out | ({"text": pa.array(kept_texts, pa.string())} if with_text else {}))

    return joined.mapInArrow(run, "doc_id long, th long, n_words long, n_removed long, kept_sha256 string" + ", text string" * with_text)


def remove_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 and text (the kept words, joined by one space) of each row."""
    texts, _, _, marks = find_repeats(docs, width, gram, hot)
    joined = texts.join(marks.hint("shuffle_hash"), ["doc_id", "th"], "left").select("doc_id", "th", "text", "spans", F.coalesce("every", F.lit(False)).alias("every"))
    return _cut(joined, True).drop("th")


def digest_repeats(docs: DataFrame, width: int = WIDTH, gram: int = GRAM, hot: int = HOT) -> DataFrame:
    """As remove_repeats, but without texts: only those of rows that lose some of their words are read again."""
    _, profile, chosen, marks = find_repeats(docs, width, gram, hot)
    marks = checkpoint(marks)
    some = chosen.dropDuplicates(["doc_id", "th"]).join(marks.where(~F.col("every")).hint("shuffle_hash"), ["doc_id", "th"])
    cut = _cut(some, False).select("doc_id", "th", "n_removed", "kept_sha256")
    whole = marks.where(F.col("every")).select("doc_id", "th", F.lit(None).cast("long").alias("n_removed"), F.sha2(F.lit(""), 256).alias("kept_sha256"))
    out = profile.join(cut.unionByName(whole), ["doc_id", "th"], "left")
    n = F.when(F.col("kept_sha256").isNull(), F.lit(0)).otherwise(F.coalesce("n_removed", "n_words")).cast("long")
    return out.select("doc_id", "n_words", n.alias("n_removed"), F.coalesce("kept_sha256", "sha").alias("kept_sha256"))
