"""Sampled segmentation over the piece lattice of a SentencePiece model, and lossless decoding.

Every text gets the model's dummy prefix; a unit is a run of spaces with the characters up to the next space, however long.
No piece spans two units, so each unit has a lattice of its own: forward filtering sums the weights of all its segmentations,
backward sampling draws one. Short units are filtered side by side, position by position, long ones one after another; a
unit takes some 200 bytes of memory a character while it is worked on. Draws depend on the row key, the unit's ordinal in its text and the
step only, so a row's result doesn't depend on partitions, batches or retries. Characters without a piece become byte
pieces. The model's scores are merge ranks; the lattice weighs a piece by (rank + 2) ** -alpha.

Cases: null text is encoded as empty text, which has no piece; decoding gives "" for it. A text may be of any length. Equal
rows with equal keys get equal pieces; null keys share one seed. An empty table gives an empty result. Columns other than
the key and the text aren't read.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import byte_slices, mix64, small_batches, text_bytes

LONG_UNIT = 64
CACHE_UNITS, CACHE_EDGES = 120_000, 8_000_000
_STEP = np.uint64(0x9E3779B97F4A7C15)
_MULT = np.uint64(0xD6E8FEB86659FD93)


class _HashTable:
    """Open addressing over 64-bit keys, looked up in bulk."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.bits = max(8, int(len(keys) * 4).bit_length())
        self.mask = (1 << self.bits) - 1
        self.keys = np.zeros(self.mask + 1, np.uint64)
        self.values = np.full(self.mask + 1, -1, np.int64)
        for k, v in zip(keys.tolist(), values.tolist(), strict=True):
            s = k >> (64 - self.bits)
            while self.values[s] >= 0 and int(self.keys[s]) != k:
                s = (s + 1) & self.mask
            self.keys[s], self.values[s] = k, v

    def get(self, keys: np.ndarray) -> np.ndarray:
        slot = (keys >> np.uint64(64 - self.bits)).astype(np.int64)
        out = np.where(self.keys[slot] == keys, self.values[slot], -1)
        todo = np.flatnonzero((out < 0) & (self.values[slot] >= 0))
        at = slot[todo]
        while len(todo):
            at = (at + 1) & self.mask
            hit = self.keys[at] == keys[todo]
            out[todo[hit]] = self.values[at[hit]]
            go = ~hit & (self.values[at] >= 0)
            todo, at = todo[go], at[go]
        return out


def _filter_one(edge: list[int], frm: np.ndarray, weight: np.ndarray) -> list[float]:
    """Log sums of all paths to each node of one unit; edge holds the first incoming edge of its nodes, and the end."""
    low = edge[0]
    origin = int(frm[low]) if edge[-1] > low else 0  # the unit's first node
    source, w = (frm[low : edge[-1]] - origin).tolist(), weight[low : edge[-1]].tolist()
    total = [0.0]
    for a, b in zip(edge[1:], edge[2:], strict=False):
        paths = [total[source[e]] + w[e] for e in range(a - low, b - low)]
        top = max(paths)
        total.append(top + math.log(sum([math.exp(x - top) for x in paths])))
    return total


class Lattice:
    """Sampler and decoder of one model file; lattices of units seen before are kept up to a bound."""

    def __init__(self, path: str, alpha: float = 1.0):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.vocab_size()
        self.byte_id = np.full(256, -1, np.int64)
        text: dict[str, int] = {}
        out: list[bytes] = []
        for i in range(n):
            piece = sp.id_to_piece(i)
            if sp.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                out.append(bytes([int(piece[3:5], 16)]))
            elif sp.is_control(i) or sp.is_unknown(i):
                out.append(b"")
            else:
                piece = piece.replace("▁", " ")
                text[piece] = i
                out.append(piece.encode())
        if (self.byte_id < 0).any():
            raise ValueError("the model has no byte pieces, so decoding would lose characters")
        if any(" " in p.lstrip(" ") for p in text):
            raise ValueError("pieces that span a space need units of another kind")
        self.alpha, self.longest = alpha, max(map(len, text))
        score = np.array([sp.get_score(i) for i in range(n)])
        self.log_weight = -alpha * np.log(np.maximum(-score, 0.0) + 2.0)
        self.byte_weight = -alpha * np.log(n + 2.0)
        heads: dict[str, int] = {}
        for piece, i in text.items():
            for k in range(1, len(piece) + 1):
                heads.setdefault(piece[:k], n)
            heads[piece] = i
        names = list(heads)
        self.vocab = n
        self.table = _HashTable(np.array([self._key(x) for x in names], np.uint64), np.array([heads[x] for x in names], np.int64))
        self.out_bytes = np.frombuffer(b"".join(out), np.uint8)
        self.out_at = np.concatenate([[0], np.cumsum([len(x) for x in out])])
        self.forget()

    @staticmethod
    def _key(piece: str) -> int:
        h = np.zeros(1, np.uint64)
        for c in piece:
            h = h * _MULT + np.uint64(ord(c) + 1)
        return int(mix64(h)[0])

    def forget(self) -> None:
        self.place: dict[str, int] = {}
        self.chars = np.zeros(0, np.int64)  # code points of each unit
        self.node = np.zeros(0, np.int64)  # the first lattice node of each unit
        self.edge = np.zeros(1, np.int64)  # the first incoming edge of each node
        self.cum = np.zeros(0, np.float32)
        self.back = np.zeros(0, np.int32)
        self.piece = np.zeros(0, np.int32)

    def _add(self, units: list[str]) -> None:
        """Forward filtering of new units, all side by side."""
        sizes = np.fromiter(map(len, units), np.int64, len(units))
        cp = np.frombuffer("".join(units).encode("utf-32-le"), np.uint32).astype(np.int64)
        first = np.cumsum(sizes) - sizes
        left = np.repeat(first + sizes, sizes) - np.arange(len(cp))  # characters from here to the unit's end
        unit = np.repeat(np.arange(len(units)), sizes)
        frm, to, pid = [], [], []
        alive, h = np.arange(len(cp)), np.zeros(len(cp), np.uint64)
        single = np.zeros(len(cp), bool)
        node = np.arange(len(cp)) + unit  # a unit of k characters has k + 1 nodes
        for k in range(1, self.longest + 1):
            keep = left[alive] >= k
            alive, h = alive[keep], h[keep]
            h = h * _MULT + (cp[alive + k - 1] + 1).astype(np.uint64)
            got = self.table.get(mix64(h))
            ends = (got >= 0) & (got < self.vocab)
            if k == 1:
                single[alive[ends]] = True
            frm.append(node[alive[ends]])
            to.append(node[alive[ends]] + k)
            pid.append(got[ends])
            alive, h = alive[got >= 0], h[got >= 0]
            if not len(alive):
                break
        bare = np.flatnonzero(~single)
        frm.append(node[bare])
        to.append(node[bare] + 1)
        pid.append(np.where(cp[bare] < 128, self.byte_id[np.minimum(cp[bare], 127)], self.vocab + cp[bare]))
        frm, to, pid = map(np.concatenate, (frm, to, pid))
        weight = np.where(pid < self.vocab, self.log_weight[np.minimum(pid, self.vocab - 1)], self.byte_weight)
        weight = np.where((pid < self.vocab) & (self.out_at[np.minimum(pid, self.vocab - 1) + 1] - self.out_at[np.minimum(pid, self.vocab - 1)] == 0), -1e9, weight)
        nodes = len(cp) + len(units)
        depth = np.arange(nodes) - np.repeat(first + np.arange(len(units)), sizes + 1)
        order = np.lexsort((frm, to))
        frm, to, pid, weight = frm[order], to[order], pid[order], weight[order]
        edge = np.searchsorted(to, np.arange(nodes + 1))
        total = np.zeros(nodes)
        for u in np.flatnonzero(sizes > LONG_UNIT).tolist():
            a = int(first[u]) + u
            total[a : a + sizes[u] + 1] = _filter_one(edge[a : a + sizes[u] + 2].tolist(), frm, weight)
        side = np.flatnonzero(np.repeat(sizes <= LONG_UNIT, sizes + 1)[to])
        by_depth = side[np.argsort(depth[to[side]], kind="stable")]
        top_depth = int(depth[to[side]].max()) if len(side) else 0
        cuts = np.searchsorted(depth[to][by_depth], np.arange(top_depth + 2))
        for d in range(1, top_depth + 1):
            e = by_depth[cuts[d] : cuts[d + 1]]
            s = total[frm[e]] + weight[e]
            t, start = np.unique(to[e], return_index=True)
            top = np.maximum.reduceat(s, start)
            total[t] = top + np.log(np.add.reduceat(np.exp(s - np.repeat(top, np.diff(np.append(start, len(e))))), start))
        p = np.exp(total[frm] + weight - total[to])
        run = np.cumsum(p)
        base = np.concatenate([[0.0], run])[edge[:-1]]
        cum = run - base[to]
        cum[edge[1:][edge[1:] > edge[:-1]] - 1] = 2.0  # the last edge of a node takes what rounding leaves
        nodes_before, edges_before = len(self.edge) - 1, len(self.cum)
        for u in units:
            self.place[u] = len(self.place)
        self.chars = np.concatenate([self.chars, sizes])
        self.node = np.concatenate([self.node, first + np.arange(len(units)) + nodes_before])
        self.edge = np.concatenate([self.edge[:-1], edge + edges_before])
        self.cum = np.concatenate([self.cum, cum.astype(np.float32)])
        self.back = np.concatenate([self.back, (to - frm).astype(np.int32)])
        self.piece = np.concatenate([self.piece, pid.astype(np.int32)])

    def _units(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Lattice number of every unit, and the row of each."""
        column = column.cast(pa.large_string()).fill_null("")
        joined = pc.binary_join_element_wise(pa.scalar("", pa.large_string()), column, pa.scalar(" ", pa.large_string()))
        raw, offsets = text_bytes(joined)
        space = raw == 0x20
        start = np.zeros(len(raw), bool)
        start[1:] = space[1:] & ~space[:-1]
        start[offsets[:-1]] = True
        at = np.flatnonzero(start)
        row = np.searchsorted(offsets, at, "right") - 1
        text = pa.LargeStringArray.from_buffers(len(at), pa.py_buffer(np.append(at, len(raw)).astype(np.int64)), pa.py_buffer(raw))
        coded = text.dictionary_encode()
        units = coded.dictionary.to_pylist()
        if len(self.place) + len(units) > max(CACHE_UNITS, len(units)) or len(self.cum) > CACHE_EDGES:
            self.forget()
        new = [u for u in units if u not in self.place]
        if new:
            self._add(new)
        return np.fromiter(map(self.place.__getitem__, units), np.int64, len(units))[coded.indices.to_numpy()], row

    def sample(self, column: pa.Array, seeds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Piece ids of all rows and the n+1 offsets of the rows. seeds: one 64-bit number a row."""
        rows = len(column)
        empty = np.asarray(pc.equal(pc.binary_length(column.cast(pa.large_string()).fill_null("")), 0))
        unit, row = self._units(column)
        keep = ~empty[row]
        unit, row = unit[keep], row[keep]
        n = len(unit)
        first = np.searchsorted(row, np.arange(rows + 1))
        key = mix64(seeds[row] + (np.arange(n) - first[row]).astype(np.uint64) * _STEP)
        left, lane, node = self.chars[unit].copy(), np.arange(n), self.node[unit] + self.chars[unit]
        lanes, ids, step = [], [], 0
        while len(lane):
            u = (mix64(key[lane] + np.array([step], np.uint64) * _MULT) >> np.uint64(11)).astype(np.float64) * 2.0**-53
            e = self.edge[node]
            todo = np.flatnonzero(self.cum[e] <= u)
            while len(todo):
                e[todo] += 1
                todo = todo[self.cum[e[todo]] <= u[todo]]
            lanes.append(lane)
            ids.append(self.piece[e])
            node = node - self.back[e]
            left[lane] -= self.back[e]
            go = left[lane] > 0
            lane, node, step = lane[go], node[go], step + 1
        count = np.zeros(n, np.int64)
        for x in lanes:
            count[x] += 1
        end = np.cumsum(count)
        flat = np.zeros(int(end[-1]) if n else 0, np.int64)
        for k, (x, i) in enumerate(zip(lanes, ids, strict=True)):
            flat[end[x] - 1 - k] = i
        per_row = np.bincount(row, count, rows).astype(np.int64)
        wide = np.flatnonzero(flat >= self.vocab)  # characters that become two bytes or more
        if len(wide):
            coded = [self.byte_id[np.frombuffer(chr(int(c) - self.vocab).encode(), np.uint8)] for c in flat[wide]]
            more = np.ones(len(flat), np.int64)
            more[wide] = [len(c) for c in coded]
            owner = np.repeat(np.arange(rows), per_row)
            per_row = np.bincount(owner, more, rows).astype(np.int64)
            to = np.cumsum(more) - more
            grown = np.repeat(flat, more)
            for w, c in zip(to[wide].tolist(), coded, strict=True):
                grown[w : w + len(c)] = c
            flat = grown
        return flat, np.concatenate([[0], np.cumsum(per_row)])

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> pa.Array:
        """The texts of rows of piece ids; the dummy prefix goes."""
        size = self.out_at[ids + 1] - self.out_at[ids]
        ends = np.concatenate([[0], np.cumsum(size)])
        raw = self.out_bytes[np.repeat(self.out_at[ids] - ends[:-1], size) + np.arange(ends[-1])]
        edges = ends[offsets]
        start, stop = edges[:-1] + (np.diff(edges) > 0), edges[1:]
        keep = np.ones(len(raw), bool)
        keep[edges[:-1][np.diff(edges) > 0]] = False
        at = np.concatenate([[0], np.cumsum(stop - start)]).astype(np.int64)
        return pa.LargeStringArray.from_buffers(len(offsets) - 1, pa.py_buffer(at), pa.py_buffer(raw[keep]))


_lattices: dict[tuple, Lattice] = {}


def lattice(path: str, alpha: float) -> Lattice:
    if (path, alpha) not in _lattices:
        _lattices[path, alpha] = Lattice(path, alpha)
    return _lattices[path, alpha]


def row_seeds(keys: pa.Array, seed: int) -> np.ndarray:
    words = ("\0" if k is None else str(k) for k in keys.to_pylist())
    return mix64(np.fromiter((zlib.crc32(w.encode()) | zlib.adler32(w.encode()) << 32 for w in words), np.uint64, len(keys)) + np.uint64(seed))


def encode_documents(docs: DataFrame, model: str, seed: int = 17, alpha: float = 1.0, key: str = "doc_id", text: str = "text") -> DataFrame:
    """key and ids, the sampled pieces of each text."""
    small_batches(docs.sparkSession)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = lattice(model, alpha)
        for whole in batches:
            for batch in byte_slices(whole, limit=1 << 20):
                ids, at = sampler.sample(batch.column("text"), row_seeds(batch.column("key"), seed))
                yield pa.RecordBatch.from_pydict({key: batch.column("key"), "ids": pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids, pa.int32()))})

    source = docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text"))
    return source.mapInArrow(encode, f"`{key}` {docs.schema[key].dataType.simpleString()}, ids array<int>")


def decode_documents(encoded: DataFrame, model: str, key: str = "doc_id", ids: str = "ids") -> DataFrame:
    """key and text of rows of piece ids; null ids give an empty text."""
    small_batches(encoded.sparkSession)

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = lattice(model, 1.0)
        for batch in batches:
            lists = batch.column("ids")
            sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy()
            at = np.concatenate([[0], np.cumsum(sizes, dtype=np.int64)])
            yield pa.RecordBatch.from_pydict({key: batch.column("key"), "text": sampler.decode(lists.flatten().to_numpy().astype(np.int64), at).cast(pa.string())})

    source = encoded.select(F.col(key).alias("key"), F.col(ids).cast("array<int>").alias("ids"))
    return source.mapInArrow(decode, f"`{key}` {encoded.schema[key].dataType.simpleString()}, text string")


def round_trip(docs: DataFrame, model: str, seed: int = 17, alpha: float = 1.0, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row a document: pieces drawn, a checksum of their ids and whether decoding gives the text back."""
    small_batches(docs.sparkSession)

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = lattice(model, alpha)
        for whole in batches:
            for batch in byte_slices(whole, limit=1 << 20):
                ids, at = sampler.sample(batch.column("text"), row_seeds(batch.column("key"), seed))
                back = sampler.decode(ids, at)
                same = pc.equal(back, batch.column("text").cast(pa.large_string()).fill_null(""))
                view = memoryview(ids.astype("<u4").tobytes())
                crc = [zlib.crc32(view[4 * a : 4 * b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_pydict({key: batch.column("key"), "n_pieces": pa.array(np.diff(at)), "pieces_crc32": pa.array(crc, pa.int64()), "lossless": same})

    source = docs.select(F.col(key).alias("key"), F.col(text).cast("string").alias("text"))
    return source.mapInArrow(check, f"`{key}` {docs.schema[key].dataType.simpleString()}, n_pieces long, pieces_crc32 long, lossless boolean")


def encode_table(docs: DataFrame, model: str, seed: int = 17, alpha: float = 1.0) -> DataFrame:
    """doc_id, n_pieces, ids and lossless (whether the ids decode to the text) of every row."""
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sampler = lattice(model, alpha)
        for whole in batches:
            for batch in byte_slices(whole, limit=1 << 20):
                ids, at = sampler.sample(batch.column("text"), row_seeds(batch.column("key"), seed))
                text = batch.column("text").cast(pa.large_string()).fill_null("")
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("key"), "n_pieces": pa.array(np.diff(at)), "ids": pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids, pa.int32())), "lossless": pc.equal(sampler.decode(ids, at), text)})

    source = docs.select(F.col("doc_id").alias("key"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(encode, f"doc_id {kind}, n_pieces long, ids array<int>, lossless boolean")
