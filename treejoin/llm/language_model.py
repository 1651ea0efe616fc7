"""Hashed maximum-entropy language model with a class-factored softmax, and the unigram base score.

A word falls into one of SLOTS slots by its hash, slots into CLASSES classes. The model gives
P(word | context) = P(class | context) P(slot | class, context) P(word | slot); the first two are softmaxes over hashed
features (the word before, the word before that as a skip feature, both together, and a bias), the last is the smoothed
share of the word among the training tokens of its slot, so the whole is normalised over an open vocabulary.

1. Each task turns its documents into blocks: the block's distinct words, and every token as a number in that list. Blocks
   are written once to the shared folder.
2. The distinct words of all blocks meet by hash, in parts of bounded input bytes, are counted over the training documents,
   and the counts go back to the blocks. Slot totals are a table of SLOTS rows.
3. The hashed tables grow as the cube root of the training tokens. Training is full-batch: in every round each training
   token adds to the gradient at the same weights, which is what a feature saw less what the model expects of it; sums over
   all tasks move each weight by a damped, regularised log ratio of the two. In the first round the weights are zero but for
   the unigram biases, so the expectations are closed forms of the counts and need no softmax. Sums don't depend on how rows
   are dealt to tasks (but for rounding). Equal contexts of a block are computed once.
4. Blocks meet their counts and are scored in batches.

A task of a round covers at least PER_MODEL times the model's bytes of blocks where that leaves work for all cores, so what is
sent stays a fixed share of the input. The model itself goes through the driver as a broadcast: 6 MB for 4 million
training tokens, 80 MB for 4 billion.

Cases: null or empty text is the end token alone. Rows with equal ids or texts are scored row by row. Null ids belong to the
held-out fold. If no row is for training, counts are 0 and N = 0. An empty table gives an empty result. Other columns aren't
read.
"""

from __future__ import annotations

import io
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, byte_slices, id_remainder, mix64, shared_folder, small_batches

CLASSES, MEMBERS = 32, 64
SLOTS = CLASSES * MEMBERS
CELLS_PER_ROOT, LEAST_CELLS = 48, 1024
PRIOR = 150.0
END = mix64(np.array([0xE0D], np.uint64))
BLOCK_BYTES = 12 << 20
PART_BYTES = 128 << 20
PER_MODEL = 4
CHUNKS = 8
LN10 = np.log(10.0)


def slot_of(hashes: np.ndarray) -> np.ndarray:
    return (hashes >> np.uint64(53)).astype(np.int64)


def table_bits(tokens: int) -> int:
    """log2 of the rows of each hashed table."""
    return max(int(np.ceil(np.log2(max(CELLS_PER_ROOT * tokens ** (1 / 3), LEAST_CELLS)))), 1)


@dataclass
class Model:
    """Class weights by feature row and member weights by (feature, class) row; hashed tables have 2 ** bits rows."""

    by_class: np.ndarray
    by_member: np.ndarray
    bits: int

    @classmethod
    def start(cls, slot_counts: np.ndarray, bits: int = 13) -> Model:
        """The model that gives every slot its smoothed share."""
        share = (slot_counts + 0.5).reshape(CLASSES, MEMBERS)
        by_class = np.zeros((1 + 2 * (SLOTS + 1) + (1 << bits), CLASSES), np.float32)
        by_class[0] = np.log(share.sum(1) / share.sum())
        by_member = np.zeros((CLASSES + (2 << bits), MEMBERS), np.float32)
        by_member[:CLASSES] = np.log(share / share.sum(1, keepdims=True))
        return cls(by_class, by_member, bits)

    def class_rows(self, prev: np.ndarray, skip: np.ndarray) -> list[np.ndarray]:
        pair = mix64((prev * (SLOTS + 1) + skip).astype(np.uint64)) >> np.uint64(64 - self.bits)
        return [1 + prev, 2 + SLOTS + skip, 3 + 2 * SLOTS + pair.astype(np.int64)]

    def member_rows(self, prev: np.ndarray, skip: np.ndarray, cls: np.ndarray) -> list[np.ndarray]:
        a = mix64((prev * CLASSES + cls).astype(np.uint64)) >> np.uint64(64 - self.bits)
        b = mix64((skip * CLASSES + cls + (1 << 40)).astype(np.uint64)) >> np.uint64(64 - self.bits)
        return [cls, CLASSES + a.astype(np.int64), CLASSES + (1 << self.bits) + b.astype(np.int64)]

    def class_logits(self, prev: np.ndarray, skip: np.ndarray) -> np.ndarray:
        return self.by_class[0] + sum(self.by_class.take(r, 0) for r in self.class_rows(prev, skip))

    def member_logits(self, prev: np.ndarray, skip: np.ndarray, cls: np.ndarray) -> np.ndarray:
        return sum(self.by_member.take(r, 0) for r in self.member_rows(prev, skip, cls))


def contexts(slots: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each token the slots of the word before and of the one before that; SLOTS stands for a text's start."""
    prev = np.concatenate([[SLOTS], slots[:-1]])
    skip = np.concatenate([[SLOTS, SLOTS], slots[:-2]])[: len(slots)]
    starts = first[:-1][np.diff(first) > 0]
    prev[starts] = SLOTS
    skip[starts] = SLOTS
    second = starts[np.diff(first)[np.diff(first) > 0] > 1] + 1
    skip[second] = SLOTS
    return prev, skip


def _class_key(prev: np.ndarray, skip: np.ndarray) -> np.ndarray:
    return prev * (SLOTS + 1) + skip


def _member_key(prev: np.ndarray, skip: np.ndarray, cls: np.ndarray) -> np.ndarray:
    """Ascends by the word before, then by class, so that equal rows of that feature are neighbours."""
    return (prev * CLASSES + cls) * (SLOTS + 1) + skip


def _split_member(key: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    rest, skip = np.divmod(key, SLOTS + 1)
    prev, cls = np.divmod(rest, CLASSES)
    return prev, skip, cls


def _norms(logits: np.ndarray) -> np.ndarray:
    top = logits.max(1, keepdims=True)
    logits -= top
    return top[:, 0] + np.log(np.exp(logits, out=logits) @ np.ones(logits.shape[1], logits.dtype))


def slot_log10(model: Model, slots: np.ndarray, prev: np.ndarray, skip: np.ndarray, batch: int = 8192) -> np.ndarray:
    """log10 P(slot | context) of each token; the normaliser of equal contexts is computed once."""
    cls, me = slots // MEMBERS, slots % MEMBERS
    keys, back = np.unique(_member_key(prev, skip, cls), return_inverse=True)
    if not len(keys):
        return np.zeros(0)
    p, k, c = _split_member(keys)  # what doesn't depend on the member is taken once for each of these
    norm = [_norms(model.member_logits(*(x[i : i + batch] for x in (p, k, c)))) for i in range(0, len(keys), batch)]
    fixed = model.by_class[0, c] - np.concatenate(norm).astype(np.float64)
    for r in model.class_rows(p, k):
        fixed += model.by_class[r, c]
    wide, at = np.unique(_class_key(p, k), return_inverse=True)
    norm = [_norms(model.class_logits(*np.divmod(wide[i : i + batch], SLOTS + 1))) for i in range(0, len(wide), batch)]
    fixed -= np.concatenate(norm)[at]
    out = fixed[back]
    for r in model.member_rows(p, k, c):
        out += model.by_member[r[back], me]
    return out / LN10


def seen(model: Model, slots: np.ndarray, prev: np.ndarray, skip: np.ndarray, out: list[np.ndarray]) -> None:
    """Add to out what the features of these tokens saw: by class, by member, and by (member row, class)."""
    cls, me = slots // MEMBERS, slots % MEMBERS
    for t, rows, column, width in ((0, model.class_rows(prev, skip), cls, CLASSES), (1, model.member_rows(prev, skip, cls)[1:], me, MEMBERS)):
        for r in rows:
            out[t] += np.bincount(r * width + column, minlength=out[t].size).reshape(out[t].shape)
    for r in model.member_rows(prev, skip, cls)[1:]:
        out[2] += np.bincount(r * CLASSES + cls, minlength=out[2].size).reshape(out[2].shape)


def _runs(rows: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Neighbours of one row added up."""
    start = np.flatnonzero(np.concatenate([[True], rows[1:] != rows[:-1]]))
    return (rows[start], np.add.reduceat(x, start, axis=0)) if len(start) < len(rows) else (rows, x)


def _add_rows(out: np.ndarray, rows: np.ndarray, x: np.ndarray) -> None:
    """out[rows] += x, where rows repeat."""
    rows, x = _runs(rows, x)
    order = np.argsort(rows.astype(np.uint16) if len(out) <= 1 << 16 else rows, kind="stable")  # 16 bits are sorted by radix
    rows, x = _runs(rows[order], x.take(order, 0))
    out[rows] += x


def expected(model: Model, slots: np.ndarray, prev: np.ndarray, skip: np.ndarray, out: list[np.ndarray], batch: int = 4096) -> None:
    """Add to out what the model expects the features of these tokens to see, by class and by member."""

    def shares(logits: np.ndarray, n: np.ndarray) -> np.ndarray:
        logits -= logits.max(1, keepdims=True)
        np.exp(logits, out=logits)
        logits *= (n / (logits @ np.ones(logits.shape[1], logits.dtype)))[:, None].astype(np.float32)
        return logits

    keys, n = np.unique(_member_key(prev, skip, slots // MEMBERS), return_counts=True)
    p, k, _ = _split_member(keys)
    wide, at = np.unique(_class_key(p, k), return_inverse=True)
    total = np.bincount(at, n, len(wide))
    for i in range(0, len(wide), batch):
        p, k = np.divmod(wide[i : i + batch], SLOTS + 1)
        x = shares(model.class_logits(p, k), total[i : i + batch])
        for r in model.class_rows(p, k):
            _add_rows(out[0], r, x)
    for i in range(0, len(keys), batch):
        p, k, c = _split_member(keys[i : i + batch])
        y = shares(model.member_logits(p, k, c), n[i : i + batch])
        for r in model.member_rows(p, k, c)[1:]:
            _add_rows(out[1], r, y)


def _moved(weights: np.ndarray, first: int, saw: np.ndarray, expects: np.ndarray, prior: np.ndarray, rate: float) -> np.ndarray:
    """Weights moved by rate times the log ratio of what features saw to what was expected; rows before `first` are biases.

    Both sides get PRIOR pseudo-observations: spread as the start model has them on one side, as the weights alone would
    spread them on the other, which draws weights to zero.
    """
    own = prior * np.exp(weights)
    own /= np.maximum(own.sum(1, keepdims=True), 1e-9)
    up = np.log((saw + PRIOR * prior + 1e-9) / (expects + PRIOR * own + 1e-9))
    up[:first] = 0
    return (weights + rate * up).astype(np.float32)


BLOCK = "kind int, part int, block long, words binary, counts binary, ids array<{0}>, fold array<int>, first binary, sequence binary, slots binary"


def _blocks(docs: DataFrame, parts: int, fold: int, folder: str) -> None:
    """Write the blocks: kind 0 rows hold a part of a block's distinct words and their training counts, kind 1 rows the rest."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = BLOCK.format(kind)
    names = [x.strip().split(" ")[0] for x in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        types = {"kind": pa.int32(), "part": pa.int32(), "block": pa.int64(), "words": pa.binary(), "counts": pa.binary(), "fold": pa.list_(pa.int32()), "first": pa.binary(), "sequence": pa.binary(), "slots": pa.binary()}
        number, held, size = TaskContext.get().partitionId() << 24, [], 0

        def emit(**row) -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({n: pa.array([row.get(n)], types.get(n) or pa.list_(held[0][0].type)) for n in names})

        def close() -> Iterator[pa.RecordBatch]:
            nonlocal number, held, size
            folds = pa.concat_arrays([x[1] for x in held]).to_numpy()
            lengths = np.concatenate([np.diff(x[3]) + 1 for x in held])
            first = np.concatenate([[0], np.cumsum(lengths)])
            tokens = np.empty(first[-1], np.uint64)
            body = np.ones(len(tokens), bool)
            body[first[1:] - 1] = False
            tokens[body], tokens[~body] = np.concatenate([x[2] for x in held]), END[0]
            words, sequence = np.unique(tokens, return_inverse=True)
            part = (mix64(words) % np.uint64(parts)).astype(np.int64)
            order = np.argsort(part, kind="stable")  # words are listed by part, then by hash
            place = np.empty(len(order), np.int64)
            place[order] = np.arange(len(order))
            words, sequence, part = words[order], place[sequence], part[order]
            train = np.bincount(sequence, np.repeat(folds != fold, lengths), len(words)).astype(np.uint32)
            cut = np.searchsorted(part, np.arange(parts + 1))
            for p in range(parts):
                a, b = cut[p], cut[p + 1]
                if b > a:
                    yield emit(kind=0, part=p, block=number, words=words[a:b].tobytes(), counts=train[a:b].tobytes())
            yield emit(kind=1, block=number, ids=pa.concat_arrays([x[0] for x in held]).to_pylist(), fold=folds.tolist(), first=first.tobytes(), sequence=sequence.astype(np.uint32).tobytes(), slots=slot_of(words).astype(np.uint16).tobytes())
            number, held, size = number + 1, [], 0

        for whole in batches:
            for batch in byte_slices(whole):
                w = Words(batch.column("text"), lower=True)
                held.append((batch.column("doc_id"), batch.column("fold"), w.hash, w.first))
                size += len(w.raw)
                if size >= BLOCK_BYTES:
                    yield from close()
        if held:
            yield from close()

    docs.mapInArrow(run, schema).write.option("compression", "zstd").parquet(folder)


def _count(blocks: DataFrame, parts: int) -> DataFrame:
    """(part, block, counts) with global training counts, and with a null block the totals of a chunk (part) of the slots."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []

        def close() -> Iterator[pa.RecordBatch]:
            words = np.concatenate([np.frombuffer(r[2], np.uint64) for r in held])
            u, inverse = np.unique(words, return_inverse=True)
            c = np.bincount(inverse, np.concatenate([np.frombuffer(r[3], np.uint32) for r in held]), len(u)).astype(np.int64)
            at = np.cumsum([0, *(len(r[2]) // 8 for r in held)])
            for r, a, b in zip(held, at, at[1:], strict=False):
                yield pa.RecordBatch.from_pydict({"part": pa.array([r[0]], pa.int32()), "block": pa.array([r[1]], pa.int64()), "counts": pa.array([c[inverse[a:b]].tobytes()], pa.binary())})
            s = slot_of(u)
            totals = np.stack([np.bincount(s, c, SLOTS), np.bincount(s, c > 0, SLOTS)]).astype(np.int64)
            for k, cells in enumerate(np.split(totals, CHUNKS, axis=1)):
                yield pa.RecordBatch.from_pydict({"part": pa.array([k], pa.int32()), "block": pa.nulls(1, pa.int64()), "counts": pa.array([cells.tobytes()], pa.binary())})

        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("part", "block", "words", "counts")), strict=True):
                if held and held[0][0] != row[0]:
                    yield from close()
                    held = []
                held.append(row)
        if held:
            yield from close()

    source = blocks.where(F.col("kind") == 0).select("part", "block", "words", "counts")
    return source.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(run, "part int, block long, counts binary")


def _slot_totals(counts: DataFrame) -> np.ndarray:
    """Training tokens and distinct training words of each slot: 2 x SLOTS numbers, summed on the executors."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, b in zip(batch.column("part").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                sums[k] = sums.get(k, 0) + np.frombuffer(b, np.int64)
        if sums:
            yield pa.RecordBatch.from_pydict({"part": pa.array(list(sums), pa.int32()), "counts": pa.array([x.tobytes() for x in sums.values()], pa.binary())})

    out = np.zeros((2, CHUNKS, SLOTS // CHUNKS), np.int64)
    rows = counts.where(F.col("block").isNull()).select("part", "counts").repartition("part").mapInArrow(add, "part int, counts binary")
    for r in rows.collect():
        out[:, r["part"]] += np.frombuffer(r["counts"], np.int64).reshape(2, -1)
    return out.reshape(2, SLOTS).astype(np.float64)


def _arrays(batch: pa.RecordBatch, i: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    first = np.frombuffer(batch.column("first")[i].as_py(), np.int64)
    sequence = np.frombuffer(batch.column("sequence")[i].as_py(), np.uint32)
    words = np.frombuffer(batch.column("slots")[i].as_py(), np.uint16).astype(np.int64)
    return first, sequence, words


def _summed(blocks: DataFrame, fold: int, tasks: int, shapes: list[tuple[int, int]], add) -> list[np.ndarray]:
    """Tables of the given shapes, to which `add(tables, slots, prev, skip)` adds for the training tokens of each block."""
    rows = [max(1, (1 << 18) // w) for _, w in shapes]  # about 1 MB of sums a row

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tables, some = [np.zeros(x, np.float64) for x in shapes], False
        for batch in batches:
            for i in range(batch.num_rows):
                first, sequence, words = _arrays(batch, i)
                slots = words[sequence]
                prev, skip = contexts(slots, first)
                at = np.flatnonzero(np.repeat(np.array(batch.column("fold")[i].as_py()) != fold, np.diff(first)))
                if len(at):
                    some = True
                    add(tables, slots[at], prev[at], skip[at])
        for t, x in enumerate(tables if some else []):
            for c in range(0, len(x), rows[t]):
                yield pa.RecordBatch.from_pydict({"key": pa.array([t << 32 | c], pa.int64()), "sums": pa.array([x[c : c + rows[t]].astype(np.float32).tobytes()], pa.binary())})

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, b in zip(batch.column("key").to_pylist(), batch.column("sums").to_pylist(), strict=True):
                sums[k] = sums.get(k, 0) + np.frombuffer(b, np.float32).astype(np.float64)
        for k, x in sums.items():
            yield pa.RecordBatch.from_pydict({"key": pa.array([k], pa.int64()), "sums": pa.array([x.astype(np.float32).tobytes()], pa.binary())})

    source = blocks.where(F.col("kind") == 1).select("fold", "first", "sequence", "slots").coalesce(tasks)
    parts = source.mapInArrow(run, "key long, sums binary").repartition("key").mapInArrow(total, "key long, sums binary")
    out = [np.zeros(x, np.float32) for x in shapes]
    for r in parts.collect():  # the rows of one model
        t, c = r["key"] >> 32, r["key"] & 0xFFFFFFFF
        x = np.frombuffer(r["sums"], np.float32).reshape(-1, shapes[t][1])
        out[t][c : c + len(x)] = x
    return out


def train(blocks: DataFrame, slot_n: np.ndarray, fold: int, rounds: int, text_bytes: int) -> Model:
    """Full-batch gradient rounds over the training tokens of all blocks."""
    model = Model.start(slot_n, table_bits(int(slot_n.sum())))
    if not slot_n.any() or not rounds:
        return model
    size = [model.by_class.shape, model.by_member.shape]
    context = blocks.sparkSession.sparkContext
    tasks = max(context.defaultParallelism, text_bytes // (PER_MODEL * (model.by_class.nbytes + model.by_member.nbytes)))
    weights = Model(np.zeros((0, CLASSES), np.float32), np.zeros((0, MEMBERS), np.float32), model.bits)  # only its hashing is used
    saw_class, saw_member, members_of = _summed(blocks, fold, tasks, [*size, (size[1][0], CLASSES)], lambda tables, *tokens: seen(weights, *tokens, tables))
    by_class = np.exp(model.by_class[:1].astype(np.float64))
    prior_class = np.repeat(by_class / by_class.sum(), size[0][0], 0)
    expects_member = members_of @ np.exp(model.by_member[:CLASSES].astype(np.float64))
    prior_member = expects_member / np.maximum(expects_member.sum(1, keepdims=True), 1e-9)
    expects = [saw_class.sum(1, keepdims=True) * prior_class, expects_member]
    for k in range(rounds):
        if k:
            shared = context.broadcast((model.by_class, model.by_member, model.bits))
            expects = _summed(blocks, fold, tasks, size, lambda tables, *tokens: expected(Model(*shared.value), *tokens, tables))  # noqa: B023
            shared.destroy()
        rate = 0.5 if k else 0.6
        # the biases' prior rows aren't used, as biases stay
        model = Model(_moved(model.by_class, 1, saw_class, expects[0], prior_class, rate), _moved(model.by_member, CLASSES, saw_member, expects[1], prior_member, rate), model.bits)
    return model


def score_documents(docs: DataFrame, folds: int = 10, fold: int = 0, rounds: int = 2) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score of every row of docs."""
    spark = docs.sparkSession
    small_batches(spark)
    kind = docs.schema["doc_id"].dataType.simpleString()
    folder = shared_folder(spark)
    source = docs.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"), id_remainder(F.col("doc_id"), folds).alias("fold"))
    size = source.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shuffle = int(spark.conf.get("spark.sql.shuffle.partitions"))
    _blocks(source, max(shuffle, -(-size // PART_BYTES)), fold, f"{folder}/blocks")
    blocks = spark.read.schema(BLOCK.format(kind)).parquet(f"{folder}/blocks")
    _count(blocks, max(shuffle, -(-size // PART_BYTES))).write.option("compression", "zstd").parquet(f"{folder}/counts")
    counts = spark.read.schema("part int, block long, counts binary").parquet(f"{folder}/counts")
    slot_n, slot_v = _slot_totals(counts)
    model = train(blocks, slot_n, fold, rounds, size)
    n_train, base_norm = int(slot_n.sum()), np.log10(slot_n.sum() + 0.1 * (slot_v.sum() + 1))
    slot_norm = np.log10(slot_n + 0.1 * (slot_v + 1))
    shared = spark.sparkContext.broadcast((model.by_class, model.by_member, model.bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net, parts_of, last = Model(*shared.value), [], None
        for batch in batches:
            for i in range(batch.num_rows):
                block = batch.column("block")[i].as_py()
                if block != last:
                    parts_of, last = [], block
                if batch.column("kind")[i].as_py() == 0:
                    parts_of.append(np.frombuffer(batch.column("counts")[i].as_py(), np.int64))
                    continue
                first, sequence, words = _arrays(batch, i)
                c = np.concatenate(parts_of)
                slots = words[sequence]
                prev, skip = contexts(slots, first)
                plain = np.log10(c + 0.1)[sequence]
                full = slot_log10(net, slots, prev, skip) + plain - slot_norm[slots]
                known = (c > 0)[sequence]
                n = np.diff(first)
                total = lambda x: np.add.reduceat(x, first[:-1])  # noqa: B023, E731
                folds_of = np.array(batch.column("fold")[i].as_py())
                yield pa.RecordBatch.from_pydict({
                    "doc_id": batch.column("ids")[i].values, "held_out": pa.array(folds_of == fold), "n_tokens": pa.array(n), "n_known": pa.array(total(known.astype(np.int64))),
                    "train_tokens": pa.array(np.full(len(n), n_train)), "base_score": pa.array(total(plain) - n * base_norm), "score": pa.array(total(full)),
                })

    empty = F.lit(None)
    mine = counts.where(F.col("block").isNotNull()).select("block", F.lit(0).alias("kind"), "part", "counts", empty.cast(f"array<{kind}>").alias("ids"), empty.cast("array<int>").alias("fold"), *[empty.cast("binary").alias(c) for c in ("first", "sequence", "slots")])
    rest = blocks.where(F.col("kind") == 1).select("block", "kind", F.lit(0).alias("part"), "counts", "ids", "fold", "first", "sequence", "slots")
    together = mine.unionByName(rest).repartition(max(shuffle, -(-size // BLOCK_BYTES)), "block").sortWithinPartitions("block", "kind", "part")
    return together.mapInArrow(run, f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
