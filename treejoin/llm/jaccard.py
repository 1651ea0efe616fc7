"""N-gram Jaccard join by token-combination prefixes.

Tokens are a document's distinct k-word shingles as 64-bit hashes. A corpus-wide count table, one byte a cell, parts them
into two classes: a token whose cell counts at most RARE occurrences is rare, and it is in at most so many sets; all others
are frequent. A set of n tokens can differ from a similar set in at most d of its own.

* A set with more than d rare tokens is indexed by single tokens: its first d + 1 rare ones, rarest first. So rows depend on
  the set's size, and not on how full the table is.
* A set with d rare tokens or fewer is indexed by all of them, and its prefix is extended over its frequent tokens, which are
  indexed in combinations only: they are dealt by token hash into more groups than two similar sets can differ in, and each
  group's tokens are one combination of k tokens. Groups are numbered within size classes (a set also enters the next class
  if it may be similar to a set there). A set of which too many groups are empty, so that the groups it agrees in might be the
  empty ones, is also indexed by the plain prefix of its frequent tokens.

No similar pair is lost: if both sets have many rare tokens, the prefix principle holds for single tokens; if one has, its
prefix meets all rare tokens of the other; if neither has, they share a rare token, or all their overlap is frequent, and
then they agree in a group that isn't empty, or both have the plain prefix. The table has at most 2 ** TABLE_BITS cells; as
it fills up, on inputs of some 10 GB, more and more tokens count as frequent, and combinations take over.

1. A pass over the texts makes set sizes, 128-bit set digests and the count table. Equal sets are represented once.
2. A second pass makes signatures. A rare token's block has at most RARE sets, so all its pairs are candidates, and each is
   held against parity bitmaps of about two bits a token: the bits in which two bitmaps differ are a lower bound of the sets'
   difference. In a combination's block every set is linked to one centre, so that rows grow with the blocks and not with
   their squares; components of these links hold every similar pair, and bitmaps refine them.
3. The sets of refined components meet in tasks, large components in chunk pairs, and all overlaps are counted exactly.
4. Verified links give the classes (alternating stars), and each set's number of links.

Cases: null or empty text has an empty set, no links and its own class. A text with fewer than k words is one shingle. Rows
with one doc_id count as one node of the links; a null id has a null class and no links. Ties and repeated rows are equal
sets. Very long texts are processed whole. An empty table gives an empty result. Other columns pass through
`keep_representatives`, which never drops a row with a null id.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Words, byte_slices, checkpoint, fresh_prefix, mix64, small_batches
from .components import components

RARE = 8
TABLE_BITS = 24
CHUNKS = 64
GROWTH = 1.5


def shingles(column: pa.Array, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingles of each row in ascending order, and the n+1 offsets of the rows."""
    w = Words(column, lower=True)
    sizes = np.diff(w.first)
    h, n = w.hash, len(w.hash)
    full = np.zeros(0, np.uint64)
    row = np.zeros(0, np.int64)
    if n >= k:
        g = np.full(n - k + 1, np.uint64(k))
        for j in range(k):
            g = g * np.uint64(0xD6E8FEB86659FD93) + h[j : j + len(g)]
        owner = w.row_of_word()[: len(g)]
        ok = np.arange(len(g)) + k <= w.first[1:][owner]
        full, row = mix64(g[ok]), owner[ok]
    short = np.flatnonzero((sizes > 0) & (sizes < k))
    if len(short):
        extra = []
        for i in short.tolist():
            words = h[w.first[i] : w.first[i + 1]]
            x = np.full(1, np.uint64(len(words)))
            for v in words:
                x = x * np.uint64(0xD6E8FEB86659FD93) + v
            extra.append(mix64(x))
        full, row = np.concatenate([full, *extra]), np.concatenate([row, short])
    order = np.lexsort((full, row))
    full, row = full[order], row[order]
    new = np.ones(len(full), bool)
    new[1:] = (full[1:] != full[:-1]) | (row[1:] != row[:-1])
    full, row = full[new], row[new]
    return full, np.searchsorted(row, np.arange(w.rows + 1))


def needed(n: np.ndarray, percent: int) -> np.ndarray:
    """The overlap that a set of n tokens needs with any similar set."""
    return (percent * n + 99) // 100


def bitmap_bits(cls: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Bits of a bitmap in a size class: a power of two, so that longer bitmaps fold to shorter ones."""
    return 1 << np.maximum(6, np.ceil(np.log2(2.0 * bounds[cls + 1])).astype(np.int64))


def parity_bitmaps(flat: np.ndarray, at: np.ndarray) -> list[bytes]:
    """For each set the parities of its tokens over the bits that the class above its own needs."""
    n = np.diff(at)
    bounds = size_classes(int(n.max()) if len(n) else 1)
    bits = bitmap_bits(np.searchsorted(bounds, n, "right"), bounds)
    first = np.concatenate([[0], np.cumsum(bits)])
    cell = np.repeat(first[:-1], n) + (mix64(flat) & np.repeat(bits - 1, n).astype(np.uint64)).astype(np.int64)
    packed = np.packbits((np.bincount(cell, minlength=int(first[-1])) & 1).astype(bool), bitorder="little").tobytes()
    return [packed[a // 8 : b // 8] for a, b in zip(first[:-1].tolist(), first[1:].tolist(), strict=True)]


def fold(bitmap: bytes, bits: int) -> np.ndarray:
    """A parity bitmap over fewer bits."""
    return np.bitwise_xor.reduce(np.frombuffer(bitmap, np.uint64).reshape(-1, bits // 64), axis=0)


def table_bits(text_bytes: int) -> int:
    """log2 of the cells of the count table: one cell for eight bytes of text, as far as the table goes."""
    return min(max((text_bytes // 8).bit_length(), 18), TABLE_BITS)


def cell_of(tokens: np.ndarray, bits: int) -> np.ndarray:
    return (tokens >> np.uint64(64 - bits)).astype(np.int64)


def _profile(texts: DataFrame, k: int, bits: int) -> DataFrame:
    """Rows of documents (doc_id, th, n, digest, bitmap) and, with a null digest, rows of the count table (chunk, counts)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, np.uint8)
        for whole in batches:
            for batch in byte_slices(whole):
                flat, at = shingles(batch.column("text"), k)
                cell, n = np.unique(cell_of(flat, bits).astype(np.uint32), return_counts=True)
                counts[cell] = np.minimum(counts[cell] + n, 255)
                digest = [hashlib.blake2b(flat[a:b].tobytes(), digest_size=16).digest() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
                n = batch.num_rows
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "th": batch.column("th"), "n": pa.array(np.diff(at)), "digest": pa.array(digest, pa.binary()), "bitmap": pa.array(parity_bitmaps(flat, at), pa.binary()), "chunk": pa.nulls(n, pa.int32()), "counts": pa.nulls(n, pa.binary())})
        if counts.any():
            parts = [pa.compress(x.tobytes(), "zstd", asbytes=True) for x in counts.reshape(CHUNKS, -1)]
            yield pa.RecordBatch.from_pydict({"doc_id": pa.nulls(CHUNKS, pa.int64()), "th": pa.nulls(CHUNKS, pa.int64()), "n": pa.nulls(CHUNKS, pa.int64()), "digest": pa.nulls(CHUNKS, pa.binary()), "bitmap": pa.nulls(CHUNKS, pa.binary()), "chunk": pa.array(range(CHUNKS), pa.int32()), "counts": pa.array(parts, pa.binary())})

    return texts.mapInArrow(run, "doc_id long, th long, n long, digest binary, bitmap binary, chunk int, counts binary")


def _count_table(profile: DataFrame, bits: int) -> np.ndarray:
    """The summed count table: at most 255 a cell, which stands for that and more."""
    size = (1 << bits) // CHUNKS

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for c, b in zip(batch.column("chunk").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                mine = np.frombuffer(pa.decompress(b, size, "zstd", asbytes=True), np.uint8)
                sums[c] = np.minimum(sums.get(c, 0) + mine.astype(np.uint16), 255)
        for c, x in sums.items():
            yield pa.RecordBatch.from_pydict({"chunk": pa.array([c], pa.int32()), "counts": pa.array([x.astype(np.uint8).tobytes()], pa.binary())})

    out = np.zeros((CHUNKS, size), np.uint8)
    rows = profile.where(F.col("digest").isNull()).select("chunk", "counts").repartition("chunk").mapInArrow(add, "chunk int, counts binary")
    for r in rows.collect():
        out[r["chunk"]] = np.frombuffer(r["counts"], np.uint8)
    return out.reshape(-1)


def size_classes(top: int) -> np.ndarray:
    """Lower bounds of the size classes up to a size of top, and one more."""
    out = [1]
    while out[-1] <= top:
        out.append(max(out[-1] + 1, int(out[-1] * GROWTH)))
    return np.array([*out, max(out[-1] + 1, int(out[-1] * GROWTH)), int(out[-1] * GROWTH**2) + 2])


def groups_of(largest: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """For classes with sets of at most `largest` tokens: the number of groups, and the empty ones that are harmless."""
    differ = 2 * largest * (100 - percent) // (100 + percent)
    spare = 3 + differ // 8
    return differ + 1 + spare, spare


def _prefixes(tokens: np.ndarray, seen: np.ndarray, owner: np.ndarray, want: np.ndarray) -> np.ndarray:
    """Places of the first want[i] tokens of each set i, rarest first; owner ascends."""
    order = np.lexsort((tokens, seen, owner))
    size = np.bincount(owner, minlength=len(want))
    rank = np.arange(len(order)) - np.repeat(np.cumsum(size) - size, size)
    return order[rank < want[owner[order]]]


def signatures(flat: np.ndarray, at: np.ndarray, table: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """All signatures of the sets (ascending tokens flat[at[i]:at[i+1]]) and the set of each; those of rare tokens are odd."""
    n = np.diff(at)
    bounds = size_classes(int(n.max()) if len(n) else 1)
    own = np.searchsorted(bounds, n, "right") - 1
    usable = 100 * n >= percent * (n + 1)  # else no other set can be similar
    differ = n - needed(n, percent)
    owner = np.repeat(np.arange(len(n)), n)
    seen = table[cell_of(flat, len(table).bit_length() - 1)]
    rare = np.flatnonzero((seen <= RARE) & usable[owner])
    many = np.bincount(owner[rare], minlength=len(n)) > differ
    first = _prefixes(flat[rare], seen[rare], owner[rare], np.where(many, differ + 1, n))
    first = rare[first]  # also tokens that no other set has: only a table with room for all tokens tells them
    sigs, sets = [mix64(flat[first]) | np.uint64(1)], [owner[first]]
    frequent = (seen > RARE) & (usable & ~many)[owner]
    flat, owner, seen = flat[frequent], owner[frequent], seen[frequent]
    held = np.bincount(owner, minlength=len(n))
    start_of = np.cumsum(held) - held
    for up in (0, 1):
        cls = own + up
        rows = np.flatnonzero(usable & ~many & (held > 0) & ((100 * n >= percent * bounds[cls]) if up else True))
        if not len(rows):
            continue
        count, spare = groups_of(bounds[cls[rows] + 1] - 1, percent)
        size = held[rows]
        base = np.cumsum(size) - size
        tokens = flat[np.repeat(start_of[rows] - base, size) + np.arange(size.sum())]
        spread = mix64(tokens ^ np.uint64(0x5851F42D4C957F2D))
        group = (tokens >> np.uint64(32)) * np.repeat(count, size).astype(np.uint64) >> np.uint64(32)  # ascends with the token
        whose = np.repeat(np.arange(len(rows)), size)
        new = np.ones(len(tokens), bool)
        new[1:] = (group[1:] != group[:-1]) | (whose[1:] != whose[:-1])
        start = np.flatnonzero(new)
        salt = cls[rows][whose[start]].astype(np.uint64) << np.uint64(40) | group[start]
        sigs.append(mix64(np.add.reduceat(spread, start) + mix64(salt)) & ~np.uint64(1))
        sets.append(rows[whose[start]])
        thin = count - np.bincount(whose[start], minlength=len(rows)) > spare
        if thin.any():
            pick = np.flatnonzero(thin[whose])
            mine = rows[whose[pick]]
            plain = _prefixes(tokens[pick], seen[np.repeat(start_of[rows] - base, size) + np.arange(size.sum())][pick], mine, np.where(held >= needed(n, percent), held - needed(n, percent) + 1, 0))
            salt = mix64(cls[mine[plain]].astype(np.uint64) + np.uint64(1 << 60))
            sigs.append(mix64(tokens[pick][plain] + salt) & ~np.uint64(1))
            sets.append(mine[plain])
    return np.concatenate(sigs), np.concatenate(sets)


def _signature_rows(texts: DataFrame, k: int, percent: int, table: np.ndarray) -> DataFrame:
    """(sig, node) of every set; copies in one batch are sent once."""
    shared = texts.sparkSession.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = shared.value
        for whole in batches:
            for batch in byte_slices(whole):
                flat, at = shingles(batch.column("text"), k)
                node = np.array([int.from_bytes(hashlib.blake2b(flat[a:b].tobytes(), digest_size=16).digest()[:8], "big", signed=True) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], np.int64)
                _, once = np.unique(node, return_index=True)
                sig, row = signatures(flat, at, counts, percent)
                keep = np.isin(row, once)
                yield pa.RecordBatch.from_pydict({"sig": pa.array(sig[keep].view(np.int64)), "node": pa.array(node[row[keep]])})

    return texts.select("text").mapInArrow(run, "sig long, node long")


def _candidates(rows: DataFrame) -> DataFrame:
    """Edges (a, b, pair): with pair the pairs of a rare token's sets, else links of a combination's sets to the smallest.

    One exchange, one external sort, one stream.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, centre = None, 0
        tail = np.zeros((2, 0), np.int64)  # the rare token at the end of the last batch, as far as it went
        for batch in batches:
            sig, node = batch.column("sig").to_numpy(), batch.column("node").to_numpy()
            if not len(sig):
                continue
            new = np.ones(len(sig), bool)
            new[1:] = sig[1:] != sig[:-1]
            first = np.maximum.accumulate(np.where(new, np.arange(len(sig)), 0))
            a = node[first]
            if sig[0] == last:
                a[: int(np.argmax(new[1:])) + 1 if new[1:].any() else len(sig)] = centre
            last, centre = sig[-1], a[-1]
            hit = np.flatnonzero((a != node) & (sig & 1 == 0))
            edges = [(a[hit], node[hit], False)]
            odd = np.concatenate([tail, np.stack([sig, node])[:, sig & 1 == 1]], axis=1)
            once = np.ones(odd.shape[1], bool)
            once[1:] = (np.diff(odd, axis=1) != 0).any(0)
            old = int(once[: tail.shape[1]].sum())
            odd = odd[:, once]
            for j in range(1, min(RARE, odd.shape[1])):
                same = np.flatnonzero(odd[0, j:] == odd[0, :-j])
                same = same[same + j >= old]  # others were sent with the batch before
                edges.append((odd[1, same], odd[1, same + j], True))
            tail = odd[:, odd[0] == odd[0, -1]] if odd.shape[1] else tail
            for x, y, pair in edges:
                if len(x):
                    order = np.lexsort((y, x))
                    x, y = x[order], y[order]
                    keep = np.ones(len(x), bool)
                    keep[1:] = (x[1:] != x[:-1]) | (y[1:] != y[:-1])
                    yield pa.RecordBatch.from_pydict({"a": pa.array(x[keep]), "b": pa.array(y[keep]), "pair": pa.array(np.full(int(keep.sum()), pair))})

    return rows.repartition("sig").sortWithinPartitions("sig", "node").mapInArrow(run, "a long, b long, pair boolean").distinct()


def may_be_similar(n_a: int, map_a: bytes, n_b: int, map_b: bytes, percent: int) -> bool:
    """Whether sizes and parity bitmaps allow a similarity of `percent`."""
    if 100 * min(n_a, n_b) < percent * max(n_a, n_b):
        return False
    bits = 8 * min(len(map_a), len(map_b))
    differ = int(np.bitwise_count(fold(map_a, bits) ^ fold(map_b, bits)).sum())
    return differ * (100 + percent) <= (n_a + n_b) * (100 - percent)


def _check_pairs(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) of those pairs (a, b) of nodes that bitmaps can't tell apart; sets: (node, rep, n, bitmap)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [(r[0], r[3]) for r in zip(*(batch.column(c).to_pylist() for c in ("rep", "n", "bitmap", "rep2", "n2", "bitmap2")), strict=True) if may_be_similar(*r[1:3], *r[4:], percent)]
            yield pa.RecordBatch.from_pydict({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    left = pairs.join(sets.withColumnRenamed("node", "a"), "a")
    right = sets.select(F.col("node").alias("b"), *[F.col(c).alias(c + "2") for c in ("rep", "n", "bitmap")])
    return left.join(right, "b").select("rep", "n", "bitmap", "rep2", "n2", "bitmap2").mapInArrow(run, "a long, b long")


def close_bitmaps(own: np.ndarray, n_own: np.ndarray, other: np.ndarray | None, n_other: np.ndarray | None, percent: int) -> list[tuple[int, int]]:
    """Spanning pairs of rows whose bitmaps allow a similarity of `percent`: among own, or of own with other."""
    same = other is None
    if same:
        other, n_other = own, n_own
    parent = list(range(len(own) + (0 if same else len(other))))
    shift, out = 0 if same else len(own), []

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    order = np.argsort(n_other, kind="stable")
    sizes, sorted_ = n_other[order], other[order]
    for i in range(len(own)):
        lo = np.searchsorted(sizes, -(-percent * n_own[i] // 100), "left")
        hi = np.searchsorted(sizes, 100 * n_own[i] // percent, "right")
        differ = np.bitwise_count(sorted_[lo:hi] ^ own[i]).sum(1, dtype=np.int64)
        for j in order[lo:hi][np.flatnonzero(differ * (100 + percent) <= (n_own[i] + sizes[lo:hi]) * (100 - percent))].tolist():
            a, b = root(i), root(j + shift)
            if a != b:
                parent[b] = a
                out.append((i, j))
    return out


def _refine(member: DataFrame, percent: int, chunk_sets: int = 16_000) -> DataFrame:
    """Edges (a, b) between sets of a candidate component (rep, n, bitmap, cluster) that bitmaps can't tell apart.

    Sets of a size class are compared with each other and with those of the class below that may be similar; classes of more
    than chunk_sets sets are compared in chunk pairs.
    """
    bounds = size_classes(1 << 40)
    cut = F.array(*[F.lit(int(b)) for b in bounds])
    own = F.size(F.filter(cut, lambda b: b <= F.col("n"))) - 1
    m = member.withColumn("cls", own).withColumn("cls_up", F.when(100 * F.col("n") >= percent * F.get(cut, F.col("cls") + 1), F.col("cls") + 1))
    chunks = m.groupBy("cluster", "cls").agg(F.ceil(F.count(F.lit(1)) / chunk_sets).cast("int").alias("chunks"))
    mine = m.join(chunks, ["cluster", "cls"]).withColumn("chunk", F.pmod(F.xxhash64("rep"), F.col("chunks")).cast("int"))
    pairs = F.explode(F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda j: F.struct(F.least(j, F.col("chunk")).alias("i"), F.greatest(j, F.col("chunk")).alias("j"))))
    mine = mine.withColumn("k", pairs).select("cluster", "cls", "k.i", "k.j", F.col("chunk").alias("side"), "rep", "n", "bitmap")
    below = m.where("cls_up is not null").drop("cls").withColumnRenamed("cls_up", "cls").join(chunks, ["cluster", "cls"])
    below = below.withColumn("i", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1))).select("cluster", "cls", "i", F.col("i").alias("j"), F.lit(-1).alias("side"), "rep", "n", "bitmap")
    key = ["cluster", "cls", "i", "j"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        last = None

        def close() -> pa.RecordBatch:
            _, cls, i, j = last
            bits = int(bitmap_bits(np.array([cls]), bounds)[0])
            part = {side: [r for r in held if r[0] == side] for side in {i, j, -1}}
            maps = {side: np.stack([fold(r[3], bits) for r in rows]) if rows else np.zeros((0, bits // 64), np.uint64) for side, rows in part.items()}
            size = {side: np.array([r[2] for r in rows], np.int64) for side, rows in part.items()}
            if i == j:
                found = [(part[i][x][1], part[i][y][1]) for x, y in close_bitmaps(maps[i], size[i], None, None, percent)]
                found += [(part[i][x][1], part[-1][y][1]) for x, y in close_bitmaps(maps[i], size[i], maps[-1], size[-1], percent)]
            else:
                found = [(part[i][x][1], part[j][y][1]) for x, y in close_bitmaps(maps[i], size[i], maps[j], size[j], percent)]
            return pa.RecordBatch.from_pydict({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

        for batch in batches:
            for *k, side, rep, n, bitmap in zip(*(batch.column(c).to_pylist() for c in (*key, "side", "rep", "n", "bitmap")), strict=True):
                if k != last:
                    if len(held) > 1:
                        yield close()
                    held, last = [], k
                held.append((side, rep, n, bitmap))
        if len(held) > 1:
            yield close()

    return mine.union(below).repartition(*key).sortWithinPartitions(*key).mapInArrow(run, "a long, b long")


def _sets(texts: DataFrame, k: int) -> DataFrame:
    """doc_id, cluster, the chunk pairs it belongs to and the tokens of each row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                flat, at = shingles(batch.column("text"), k)
                raw = pa.LargeBinaryArray.from_buffers(pa.large_binary(), batch.num_rows, [None, pa.py_buffer(at.astype(np.int64) * 8), pa.py_buffer(flat)]).cast(pa.binary())
                yield pa.RecordBatch.from_pydict({c: batch.column(c) for c in ("doc_id", "cluster", "chunks", "chunk")} | {"tokens": raw})

    return texts.select("doc_id", "cluster", "chunks", "chunk", "text").mapInArrow(run, "doc_id long, cluster long, chunks int, chunk int, tokens binary")


def link_sets(ids: list[int], chunk: list[int], sets: list[np.ndarray], pair: tuple[int, int], percent: int) -> tuple[list[tuple[int, int]], dict[int, int]]:
    """Spanning links and link counts of one task: all pairs within a chunk if pair is (i, i), else all pairs across.

    Sets are taken in order; the overlaps of a set with all before it come from one count over the postings of its tokens.
    """
    order = np.lexsort((ids, [len(s) for s in sets]))
    ids, chunk, sets = np.array(ids)[order], np.array(chunk)[order], [sets[i] for i in order]
    size = np.array([len(s) for s in sets])
    flat = np.concatenate(sets) if sets else np.zeros(0, np.uint64)
    owner = np.repeat(np.arange(len(sets)), size)
    by_token = np.argsort(flat, kind="stable")  # postings hold owners in ascending order
    ranked = flat[by_token]
    new = np.concatenate([[True], ranked[1:] != ranked[:-1]]) if len(ranked) else np.zeros(0, bool)
    group = np.cumsum(new) - 1
    start = np.flatnonzero(new)
    token, place = np.empty(len(flat), np.int64), np.empty(len(flat), np.int64)
    token[by_token], place[by_token] = group, np.arange(len(flat))
    posting = owner[by_token]
    first = np.cumsum(size) - size
    parent = np.arange(len(sets))
    edges, degree = [], np.zeros(len(sets), np.int64)

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for x in range(len(sets)):
        mine = slice(first[x], first[x] + size[x])
        a = start[token[mine]]
        run = place[mine] - a  # how many earlier sets hold each token
        if not run.any():
            continue
        at = np.repeat(a - (np.cumsum(run) - run), run) + np.arange(run.sum())
        both = np.bincount(posting[at], minlength=x)
        y = np.flatnonzero(both)
        y = y[100 * both[y] >= percent * (size[x] + size[y] - both[y])]
        if pair[0] != pair[1]:
            y = y[chunk[y] != chunk[x]]
        y = y[ids[y] != ids[x]]
        degree[x] += len(y)
        degree[y] += 1
        for r in {root(int(v)): int(v) for v in y}.items():
            if r[0] != root(x):
                parent[r[0]] = root(x)
                edges.append((int(ids[x]), int(ids[r[1]])))
    return edges, {int(ids[i]): int(degree[i]) for i in np.flatnonzero(degree)}


def _verify(sets: DataFrame, percent: int) -> DataFrame:
    """Rows (a, b, 0) of verified spanning links and (a, null, n) of link counts."""
    keys = F.explode(F.transform(F.sequence(F.lit(0), F.col("chunks") - 1), lambda j: F.struct(F.least(j, F.col("chunk")).alias("i"), F.greatest(j, F.col("chunk")).alias("j"))))
    rows = sets.withColumn("k", keys).select("cluster", "k.i", "k.j", "doc_id", "chunk", "tokens").repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        last = None

        def close() -> pa.RecordBatch:
            edges, degree = link_sets([r[0] for r in held], [r[1] for r in held], [np.frombuffer(r[2], np.uint64) for r in held], last[1:], percent)
            a, b = [x for x, _ in edges] + list(degree), [y for _, y in edges] + [None] * len(degree)
            return pa.RecordBatch.from_pydict({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64()), "n": pa.array([0] * len(edges) + list(degree.values()), pa.int64())})

        for batch in batches:
            for c, i, j, *row in zip(*(batch.column(x).to_pylist() for x in ("cluster", "i", "j", "doc_id", "chunk", "tokens")), strict=True):
                if (c, i, j) != last:
                    if len(held) > 1:
                        yield close()
                    held, last = [], (c, i, j)
                held.append(tuple(row))
        if len(held) > 1:
            yield close()

    return rows.mapInArrow(run, "a long, b long, n long")


def classes(docs: DataFrame, k: int = 3, percent: int = 90, chunk_sets: int = 6000, chunk_tokens: int = 1_500_000) -> DataFrame:
    """One row a document: doc_id, n_shingles, component_id and n_links (other sets that its set is linked with)."""
    small_batches(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text")).withColumn("th", F.xxhash64("text"))
    bits = table_bits(texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0)
    profile = checkpoint(_profile(texts, k, bits))
    table = _count_table(profile, bits)
    rows = profile.where(F.col("digest").isNotNull()).select("doc_id", "th", "n", "digest")
    usable = rows.where((F.col("n") > 0) & F.col("doc_id").isNotNull())
    reps = usable.groupBy("digest").agg(F.min("doc_id").alias("rep"), F.min("n").alias("n"), F.min_by("th", "doc_id").alias("th"))
    found = checkpoint(_candidates(_signature_rows(texts, k, percent, table)))
    cand = components(found.where(~F.col("pair")))
    maps = profile.where(F.col("n") > 0).select(F.col("doc_id").alias("rep"), "th", "bitmap").dropDuplicates(["rep", "th"])
    sets = reps.withColumn("node", _node("digest")).join(maps, ["rep", "th"]).select("node", "rep", "n", "bitmap")
    coarse = sets.join(cand, "node").select("rep", "n", "bitmap", F.col("component").alias("cluster"))
    pairs = found.where("pair").select("a", "b")
    edges = _refine(coarse, percent).union(_check_pairs(pairs, sets, percent))
    refined = components(edges)
    member = reps.join(refined, F.col("rep") == F.col("node")).select("rep", "th", "n", F.col("component").alias("cluster"))
    large = member.groupBy("cluster").agg(F.count(F.lit(1)).alias("m"), F.sum("n").alias("t")).where(F.col("m") > 1)
    chunks = F.greatest(F.ceil(F.col("m") / chunk_sets), F.ceil(F.col("t") / chunk_tokens)).cast("int")
    placed = member.join(large, "cluster").withColumn("chunks", chunks).withColumn("chunk", F.pmod(F.xxhash64("rep"), F.col("chunks")).cast("int"))
    found = texts.join(placed.select(F.col("rep").alias("doc_id"), "th", "cluster", "chunks", "chunk").hint("shuffle_hash"), ["doc_id", "th"]).dropDuplicates(["doc_id", "th"])
    links = checkpoint(_verify(_sets(found, k), percent))
    degree = links.where(F.col("b").isNull()).groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("n_links"))
    by_id = usable.join(reps.select("digest", "rep"), "digest").where(F.col("doc_id") != F.col("rep")).select(F.col("doc_id").alias("a"), F.col("rep").alias("b"))
    # a row whose id has several texts ties their classes together, so ids that repeat are nodes of their own
    label = components(links.where(F.col("b").isNotNull()).select("a", "b").union(_several(by_id, usable)))
    named = rows.join(reps.select("digest", "rep"), "digest", "left")
    named = named.withColumn("rep", F.when(F.col("doc_id").isNull() | (F.col("n") == 0), F.col("doc_id")).otherwise(F.col("rep")))
    named = named.join(label.select(F.col("node").alias("rep"), "component"), "rep", "left").join(degree, "rep", "left")
    return named.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "rep").alias("component_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def _node(column: str):
    """The first eight bytes of a digest as a number."""
    return F.conv(F.hex(F.substring(column, 1, 8)), 16, -10).cast("long")


def _several(by_id: DataFrame, usable: DataFrame) -> DataFrame:
    """Edges of the ids that have two sets or more; none where ids are distinct."""
    repeated = usable.groupBy("doc_id").agg(F.min("digest").alias("x"), F.max("digest").alias("y")).where(F.col("x") != F.col("y")).select(F.col("doc_id").alias("a"))
    return by_id.join(repeated, "a").select("a", "b")


def keep_representatives(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """The rows of docs with one row left of each class: the first by text hash of its smallest id. All columns stay.

    Rows with a null id belong to no class, so all of them stay.
    """
    p = fresh_prefix(docs)
    gone, th, nth = p + "gone", p + "th", p + "nth"
    label = classes(docs.select("doc_id", "text"), k, percent).where(F.col("component_id") != F.col("doc_id")).select(F.col("doc_id").alias(gone)).distinct()
    names = [F.col(f"`{c}`") for c in docs.columns]
    several = checkpoint(docs.where(F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").alias(gone)).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(gone))
    if several.isEmpty():
        return docs.join(label, F.col("doc_id") == F.col(gone), "left_anti").select(*names)
    once = docs.join(label.union(several), F.col("doc_id") == F.col(gone), "left_anti").select(*names)
    first = docs.join(several, F.col("doc_id") == F.col(gone), "left_semi").join(label, F.col("doc_id") == F.col(gone), "left_anti")
    first = first.withColumn(th, F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit(""))))
    first = first.withColumn(nth, F.row_number().over(Window.partitionBy("doc_id").orderBy(th))).where(F.col(nth) == 1)
    return once.union(first.select(*names))
