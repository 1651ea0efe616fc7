"""Toxicity: gradient-boosted trees over dense features, with isotonic calibration.

Features of a text: densities and hits of a lexicon (a short fixed list and terms learned from labelled rows: whole words
and word beginnings), nearness of a second-person word to a lexicon word, capitals, punctuation and obfuscation rates.
The lexicon and the trees are fitted on at most `max_sample` labelled rows (the ones with the smallest hashes of their ids),
which is the one bounded sample; all whole texts are scored. Labels, language, source and id are never inputs of a score.

Cases: null text is empty; an empty text has all features 0 and gets the score that the model gives to those. Without any
usable label, or with labels of one class only, the score is that class's share (0 without labels). Repeated rows are
scored row by row. An empty table gives an empty result. Other columns of the input are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Words, byte_slices, id_remainder, small_batches, span_keys, text_bytes, trimmed_spans, word_key

# Insults and second-person words of four languages.
INSULTS = "idiot stupid moron loser pathetic disgusting scum trash worthless clown idiotisch dumm blöd abschaum versager stupide débile ordure estúpido idiota basura imbécil".split()
SECOND_PERSON = "you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta vous votre tú ti usted ustedes vosotros".split()
FEATURES = ("words", "fixed_hits", "fixed_density", "term_hits", "term_density", "term_best", "term_weight", "near", "upper", "all_caps", "mark", "bang", "digit", "obfuscated", "stretched", "symbol")
PREFIX = 5


@dataclass
class Lexicon:
    """Sorted keys of words and of word beginnings, each with its log odds."""

    words: np.ndarray
    word_odds: np.ndarray
    heads: np.ndarray
    head_odds: np.ndarray


def _head_end(raw: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The end of each span's first PREFIX bytes, moved to a character border; the span's start if it is too short."""
    e = np.minimum(a + PREFIX, b)
    inside = (e < b) & ((raw[np.minimum(e, len(raw) - 1)] & 0xC0) == 0x80)
    e = e + inside
    return np.where(b - a > PREFIX, e, a)


def _weights(keys: np.ndarray, table: np.ndarray, odds: np.ndarray) -> np.ndarray:
    if not len(table):
        return np.zeros(len(keys))
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return np.where(table[at] == keys, odds[at], 0.0)


_FIXED = np.sort(np.array([word_key(w) for w in INSULTS], np.uint64))
_SECOND = np.sort(np.array([word_key(w) for w in SECOND_PERSON], np.uint64))


def _lowered(column: pa.Array, w: Words, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Lower-cased bytes with the word spans in them; letters of all scripts are folded, as the lexicon's are."""
    if not (w.raw >= 128).any():
        return w.raw, a, b  # span keys fold ASCII letters
    low = pc.utf8_lower(column.cast(pa.large_string()).fill_null(""))
    raw, offsets = text_bytes(low)
    if len(raw) == len(w.raw) and np.array_equal(offsets, w.offsets):
        return raw, a, b
    other = Words(low)  # lower-casing has moved a byte
    return other.raw, *trimmed_spans(other)


def features(column: pa.Array, lexicon: Lexicon) -> np.ndarray:
    """One row of FEATURES for each text."""
    w = Words(column)
    raw, rows = w.raw, w.rows
    a, b = trimmed_spans(w)
    row = w.row_of_word()
    low, la, lb = _lowered(column, w, a, b)
    keys = span_keys(low, la, lb)
    head_to = _head_end(low, la, lb)
    has_head = head_to > la
    head_odds = np.zeros(len(a))
    head_odds[has_head] = _weights(span_keys(low, la[has_head], head_to[has_head]), lexicon.heads, lexicon.head_odds)
    odds = np.maximum(_weights(keys, lexicon.words, lexicon.word_odds), head_odds)
    fixed = np.isin(keys, _FIXED)
    second = np.isin(keys, _SECOND)
    hit = fixed | (odds > 0)
    per = lambda x: np.bincount(row, x, rows)
    n = np.maximum(per(np.ones(len(a))), 1)
    best = np.zeros(rows)
    np.maximum.at(best, row[hit], odds[hit])
    near = np.zeros(rows)
    if second.any() and hit.any():
        where = np.flatnonzero(second)
        for i in (np.searchsorted(where, np.flatnonzero(hit)), np.searchsorted(where, np.flatnonzero(hit)) - 1):
            ok = (i >= 0) & (i < len(where))
            h, s = np.flatnonzero(hit)[ok], where[i[ok]]
            close = (row[h] == row[s]) & (np.abs(h - s) <= 5)
            np.add.at(near, row[h[close]], 1.0)
    size = np.maximum(np.diff(w.offsets), 1)
    upper_byte, mark_byte, digit_byte = (raw >= 65) & (raw <= 90), np.isin(raw, np.frombuffer(b".,;:!?'\"()-", np.uint8)), (raw >= 48) & (raw <= 57)
    cum = lambda flag: np.diff(np.concatenate([[0], np.cumsum(flag)])[w.offsets])
    symbol_byte = np.isin(raw, np.frombuffer(b"@$*#%&|", np.uint8))
    spans = lambda flag: np.concatenate([[0], np.cumsum(flag)])
    up, dg, sy = spans(upper_byte), spans(digit_byte), spans(symbol_byte)
    letters = ((raw | 32) >= 97) & ((raw | 32) <= 122) | (raw >= 128)
    le = spans(letters)
    length = b - a
    caps = (up[b] - up[a] == length) & (length > 2)
    odd = (dg[b] - dg[a] + sy[b] - sy[a] > 0) & (le[b] - le[a] >= 2) & (length <= 20)
    same = np.concatenate([[False, False], (raw[2:] == raw[1:-1]) & (raw[1:-1] == raw[:-2]) & letters[2:]]) if len(raw) > 2 else np.zeros(len(raw), bool)
    hits = per(hit.astype(float))
    cols = [n, per(fixed * 1.0), per(fixed * 1.0) / n, hits, hits / n, best, per(odds) / np.sqrt(n), near, cum(upper_byte) / size, per(caps * 1.0) / n, cum(mark_byte) / size, cum(raw == 33) / size, cum(digit_byte) / size, per(odd * 1.0) / n, cum(same) / size, cum(symbol_byte) / size]
    return np.column_stack([c.astype(np.float64) for c in cols]) if rows else np.zeros((0, len(FEATURES)))


@dataclass
class Trees:
    """Boosted regression trees on binned features, as flat arrays; `levels` and `values` are the isotonic steps."""

    edges: list
    nodes: list
    start: float
    levels: np.ndarray
    values: np.ndarray

    def margin(self, x: np.ndarray) -> np.ndarray:
        if not self.nodes:
            return np.full(len(x), self.start)
        bins = np.column_stack([np.searchsorted(e, x[:, j], "right") for j, e in enumerate(self.edges)]) if len(x) else np.zeros((0, len(self.edges)), int)
        out = np.full(len(x), self.start)
        for feature, cut, left, right, leaf in self.nodes:
            at = np.zeros(len(x), np.int64)
            for _ in range(8):
                inner = feature[at] >= 0
                if not inner.any():
                    break
                go = bins[np.arange(len(x)), np.maximum(feature[at], 0)] <= cut[at]
                at = np.where(inner, np.where(go, left[at], right[at]), at)
            out += leaf[at]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.margin(x), self.levels, self.values)


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Non-decreasing least-squares fit of y on x (pool adjacent violators); equal x are averaged first."""
    u, inverse = np.unique(x, return_inverse=True)
    weight = np.bincount(inverse).astype(float)
    mean = np.bincount(inverse, y) / weight
    blocks: list[list[float]] = []
    for m, k in zip(mean, weight, strict=True):
        blocks.append([m, k, 1])
        while len(blocks) > 1 and blocks[-2][0] >= blocks[-1][0]:
            m2, k2, c2 = blocks.pop()
            m1, k1, c1 = blocks[-1]
            blocks[-1] = [(m1 * k1 + m2 * k2) / (k1 + k2), k1 + k2, c1 + c2]
    return u, np.repeat([v for v, _, _ in blocks], [int(c) for _, _, c in blocks])


def _grow(bins: np.ndarray, g: np.ndarray, h: np.ndarray, width: int, depth: int, rate: float, ridge: float = 2.0, least: float = 10.0):
    feature, cut, left, right, leaf = [], [], [], [], []

    def add(rows: np.ndarray, d: int) -> int:
        me = len(feature)
        for xs, v in ((feature, -1), (cut, 0), (left, 0), (right, 0), (leaf, rate * g[rows].sum() / (h[rows].sum() + ridge))):
            xs.append(v)
        if d == depth or len(rows) < 2 * least:
            return me
        total_g, total_h = g[rows].sum(), h[rows].sum()
        best = (1e-6, -1, 0)
        for j in range(bins.shape[1]):
            b = bins[rows, j]
            cg, ch, cn = (np.cumsum(np.bincount(b, w, width))[:-1] for w in (g[rows], h[rows], np.ones(len(rows))))
            gain = cg**2 / (ch + ridge) + (total_g - cg) ** 2 / (total_h - ch + ridge) - total_g**2 / (total_h + ridge)
            gain[(cn < least) | (len(rows) - cn < least)] = -1
            k = int(gain.argmax())
            if gain[k] > best[0]:
                best = (gain[k], j, k)
        if best[1] >= 0:
            go = bins[rows, best[1]] <= best[2]
            feature[me], cut[me] = best[1], best[2]
            left[me] = add(rows[go], d + 1)
            right[me] = add(rows[~go], d + 1)
        return me

    add(np.arange(len(g)), 0)
    return tuple(map(np.array, (feature, cut, left, right, leaf)))


def fit_trees(x: np.ndarray, y: np.ndarray, rounds: int = 40, depth: int = 3, rate: float = 0.3, bins: int = 48, folds: int = 3) -> Trees:
    """Logistic boosting; calibrated on margins of rows that the fold's trees haven't seen."""
    if not len(y) or y.min() == y.max():
        return Trees([], [], 0.0, np.array([-1.0, 1.0]), np.full(2, y.mean() if len(y) else 0.0))
    edges = [np.unique(np.quantile(c, np.linspace(0, 1, bins + 1)[1:-1])) for c in x.T]
    edges = [np.unique(np.concatenate([e, np.unique(c)[:3]])) for e, c in zip(edges, x.T, strict=True)]
    binned = np.column_stack([np.searchsorted(e, c, "right") for e, c in zip(edges, x.T, strict=True)])
    width = bins + 6
    start = math.log(max(y.mean(), 1e-6) / max(1 - y.mean(), 1e-6))

    def boost(rows: np.ndarray) -> list:
        margin, out = np.full(len(rows), start), []
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-margin))
            tree = _grow(binned[rows], y[rows] - p, p * (1 - p), width, depth, rate)
            out.append(tree)
            margin = Trees(edges, out[-1:], 0.0, None, None).margin(x[rows]) + margin
        return out

    part = np.arange(len(y)) % folds
    margins = np.zeros(len(y))
    for k in range(folds):
        rows = np.flatnonzero(part != k)
        if y[rows].min() < y[rows].max():
            margins[part == k] = Trees(edges, boost(rows), start, None, None).margin(x[part == k])
    levels, values = isotonic(margins, y.astype(float))
    return Trees(edges, boost(np.arange(len(y))), start, levels, np.clip(values, 0, 1))


def sample_labels(docs: DataFrame, labels: DataFrame, held_out: int = 2, folds: int = 4, max_sample: int = 12000) -> DataFrame:
    """(y, text) of at most max_sample labelled training rows, those with the smallest hashes of their ids."""
    usable = labels.where((id_remainder(F.col("doc_id"), folds) != held_out) & F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    chosen = usable.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_sample)
    texts = docs.select(F.col("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return texts.join(F.broadcast(chosen), "doc_id").select("y", "text")


def fit_lexicon(sample: DataFrame, terms: int = 2000, least: int = 4, odds: float = 2.0) -> Lexicon:
    """Words and word beginnings that toxic rows hold far oftener; counted over the sample by one aggregate."""
    word = F.regexp_replace(F.lower("word"), r"""^[!"'(),.:;?*\-]{1,3}|[!"'(),.:;?*\-]{1,3}$""", "")
    words = sample.select("y", F.explode(F.array_distinct(F.split("text", r"[\x20\x09-\x0D]+"))).alias("word")).select("y", word.alias("word")).where(F.length("word") > 0)
    per_doc = words.groupBy("word").agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("q"))
    heads = words.where(F.octet_length("word") > PREFIX).select("y", F.substring("word", 1, PREFIX).alias("word")).groupBy("word").agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("q"))
    n = sample.agg(F.sum("y").alias("p"), F.sum(1 - F.col("y")).alias("q")).first()
    if not n or not n["p"] or not n["q"]:
        return Lexicon(*(np.zeros(0, t) for t in (np.uint64, float, np.uint64, float)))
    score = F.log((F.col("p") + 0.5) / (n["p"] + 1)) - F.log((F.col("q") + 0.5) / (n["q"] + 1))

    def top(df: DataFrame, fold) -> tuple[np.ndarray, np.ndarray]:
        rows = df.withColumn("o", score).where((F.col("p") >= least) & (F.col("o") >= odds)).orderBy(F.desc(F.col("o") * F.log1p("p")), "word").limit(terms).collect()
        table = {fold(r["word"]): float(r["o"]) for r in rows}
        keys = np.array(sorted(table), np.uint64)
        return keys, np.array([table[int(k)] for k in keys])

    def head_key(word: str) -> int:
        raw, e = word.encode(), PREFIX
        while e < len(raw) and raw[e] & 0xC0 == 0x80:
            e += 1
        return word_key(raw[:e].decode())

    return Lexicon(*top(per_doc, word_key), *top(heads.where(F.col("p") >= least), head_key))


def fit(docs: DataFrame, labels: DataFrame, held_out: int = 2, folds: int = 4, max_sample: int = 12000) -> tuple[Lexicon, Trees]:
    """Trees on features by the lexicon of the other half of the sample, so that no row meets terms learned from itself."""
    small_batches(docs.sparkSession)
    half = F.pmod(F.xxhash64("text"), F.lit(2))
    sample = sample_labels(docs, labels, held_out, folds, max_sample).withColumn("half", half.cast("int"))
    lexicons = [fit_lexicon(sample.where(F.col("half") != k)) for k in (0, 1)]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                both = [features(batch.column("text"), x) for x in lexicons]
                x = np.where(batch.column("half").to_numpy()[:, None] == 0, *both)
                yield pa.RecordBatch.from_pydict({"y": batch.column("y"), "x": pa.array(list(x), pa.list_(pa.float64()))})

    got = sample.mapInArrow(rows, "y int, x array<double>").toPandas()
    lexicon = fit_lexicon(sample)
    if not len(got):
        return lexicon, fit_trees(np.zeros((0, len(FEATURES))), np.zeros(0))
    x, y = np.vstack(got.x.to_list()), got.y.to_numpy().astype(float)
    order = np.lexsort([*x.T, y])  # rows come in any order
    return lexicon, fit_trees(x[order], y[order])


def score_documents(docs: DataFrame, labels: DataFrame, held_out: int = 2, folds: int = 4, cut: float = 0.3, max_sample: int = 12000) -> DataFrame:
    """doc_id, held_out, score and predicted of every row of docs."""
    lexicon, trees = fit(docs, labels, held_out, folds, max_sample)
    small_batches(docs.sparkSession)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                s = np.clip(trees.score(features(batch.column("text"), lexicon)), 0, 1)
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id"), "held_out": pc.equal(batch.column("fold"), held_out), "score": pa.array(s), "predicted": pa.array((s >= cut).astype(np.int32))})

    source = docs.select("doc_id", F.col("text").cast("string").alias("text"), id_remainder(F.col("doc_id"), folds).alias("fold"))
    return source.mapInArrow(score, f"doc_id {kind}, held_out boolean, score double, predicted int")
