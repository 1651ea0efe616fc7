"""Benchmark decontamination by template canonicalisation.

Texts are read in three ways. As a template, numbers, capitalised names and units become typed placeholders (slots) and other
words are case-folded and trimmed. As folded text, capitals are no slots, so a copy in another case is found too. As a
template of runs, neighbouring names are one slot, and so are a number's tokens and its unit, so their count may differ. Windows of
`width` tokens (a shorter item is one window of its own length) with enough literal tokens are joined by hash; a joined window
counts if the slots of document and item map one to one. A folded window with fewer literal tokens, as in an item of names or
numbers, is joined by the values themselves, and so is an item of fewer than `MIN_TOKENS` tokens.

Windows add up over shifts (place in the document less place in the item) that differ by `DRIFT` at most, each place once:
slots may differ in length in ways that runs don't fold. Slots must map one to one over all windows of such an alignment: a
value that stands for itself somewhere stands for itself everywhere, any other value must have one counterpart only, and
windows that break this don't count. The rest form chains, in which neighbours are at most `REACH` places apart, so that an
edited word doesn't end one. A document is contaminated if a chain holds `run` windows of an item, or all windows of a shorter
one, in either template or in all ways together.

The document side is filtered by a Bloom table of the benchmark's window hashes, of BLOOM_BITS bits whatever the benchmark;
what passes goes to one join.

Cases: null or empty texts have no window and are clean; an item of one token is a word and isn't searched. Equal items both
report. A row is known by its id and the hash of its text, so rows with null or equal ids are judged row by row. With an empty
benchmark all documents are clean; an empty table gives an empty result. Other columns pass through `drop_contaminated`
untouched.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Words, byte_slices, fresh_prefix, mix64, small_batches, span_keys, text_bytes, trimmed_spans, word_key

# Units that follow a number.
UNITS = "km m cm mm mi ft in kg g mg lb oz s ms min h hr hours hour minutes seconds days day years year % percent usd eur dollars dollar euros euro miles meters metres feet pounds grams litres liters".split()
_UNIT = np.sort(np.array([word_key(w) for w in UNITS], np.uint64))
NUMBER, NAME, UNIT = (np.uint64(x) for x in (0xA11CE5, 0xB0B5, 0xC0FFEE))
WIDTH, LITERALS, MIN_TOKENS, RUN, DRIFT = 8, 4, 5, 6, 8
REACH = 2 * WIDTH
BLOOM_BITS = 26


TEMPLATE, FOLDED, RUNS, VALUES = 0, 1, 2, 3  # ways of reading; VALUES only tells the hashes of windows without slots apart
KINDS, EVERY = (TEMPLATE, FOLDED, RUNS), 9  # EVERY: the windows of all kinds together


def case_folded(column: pa.Array) -> pa.Array:
    """The texts with upper and lower case of all scripts made equal; no white space is added or lost."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    try:
        return pc.replace_substring(pc.utf8_lower(pc.utf8_upper(column)), "ß", "ss")
    except pa.ArrowInvalid:  # bytes that aren't UTF-8
        rows = column.cast(pa.binary()).to_pylist()
        return pa.array([None if x is None else x.decode("utf-8", "surrogateescape").upper().casefold().encode("utf-8", "surrogateescape") for x in rows], pa.binary())


def _folded_keys(column: pa.Array, w: Words, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Keys of the case-folded words; folding seldom moves a byte, and where it does the folded words are cut anew."""
    folded = case_folded(column)
    raw, offsets = text_bytes(folded)
    if len(raw) == len(w.raw) and np.array_equal(offsets, w.offsets):
        moved = raw != w.raw
        if not (moved & ((raw < 128) != (w.raw < 128))).any():
            return span_keys(raw, a, b)
    other = Words(folded)
    return span_keys(other.raw, *trimmed_spans(other))


class Layout:
    """One way of reading a column: tokens, which are slots, what stands in the text, the first token of each row and the first word of each token."""

    def __init__(self, token: np.ndarray, slot: np.ndarray, value: np.ndarray, first: np.ndarray, word: np.ndarray):
        self.token, self.slot, self.value, self.first, self.word = token, slot, value, first, word


class Template:
    """The layouts of a column by kind."""

    def __init__(self, column: pa.Array):
        w = self.words = Words(column)
        a, b = trimmed_spans(w)
        raw = w.raw
        value = _folded_keys(column, w, a, b)
        first = raw[a] if len(a) else np.zeros(0, np.uint8)
        second = raw[np.minimum(a + 1, b - 1)] if len(a) else first
        digit = lambda c: (c >= 48) & (c <= 57)
        number = digit(first) | np.isin(first, np.frombuffer(b"$+#~<>=", np.uint8)) & digit(second)
        name = ~number & (first >= 65) & (first <= 90)
        after = np.concatenate([[False], number[:-1]]) if len(a) else number
        after[w.first[:-1][np.diff(w.first) > 0]] = False  # a number at the end of another row
        unit = after & np.isin(value, _UNIT)
        word = np.arange(len(value))
        amount = np.where(number, NUMBER, np.where(unit, UNIT, value))
        self.layout = {
            TEMPLATE: Layout(np.where(name & ~unit, NAME, amount), number | name | unit, value, w.first, word),
            FOLDED: Layout(amount, number | unit, value, w.first, word),
            RUNS: _runs(name & ~unit, number | unit, value, w.first),
        }


def _runs(name: np.ndarray, amount: np.ndarray, value: np.ndarray, first: np.ndarray) -> Layout:
    """Each run of names of a row, and each run of numbers and units, as one token."""
    slot = name | amount
    head = np.ones(len(value), bool)
    head[1:] = ~(name[1:] & name[:-1] | amount[1:] & amount[:-1])
    head[first[:-1][np.diff(first) > 0]] = True
    word = np.flatnonzero(head)
    count = np.concatenate([[0], np.cumsum(head)])
    if len(word):
        place = np.arange(len(value)) - word[count[1:] - 1]
        value = np.add.reduceat(value * (2 * place + 1).astype(np.uint64), word)
    return Layout(np.where(name[word], NAME, np.where(amount[word], NUMBER, value)), slot[word], value, count[first], word)


def windows(t: Layout, kind: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """The first token of every usable window of a width, and the window's hash."""
    n = len(t.token) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    row_end = np.repeat(t.first[1:], np.diff(t.first))
    literal = np.concatenate([[0], np.cumsum(~t.slot)])
    h = np.full(n, np.uint64(width + 64 * kind))
    for k in range(width):
        h = h * np.uint64(0xD6E8FEB86659FD93) + t.token[k : k + n]
    inside = np.arange(n) + width <= row_end[:n]
    enough = literal[width:] - literal[:n] >= min(LITERALS, width - 1)
    if kind == FOLDED:
        few = np.flatnonzero(inside & ~enough if width >= MIN_TOKENS else inside)
        plain = np.full(len(few), np.uint64(width + 64 * VALUES))
        for k in range(width):
            plain = plain * np.uint64(0xD6E8FEB86659FD93) + t.value[few + k]
        h[few] = plain
        enough = inside
    at = np.flatnonzero(inside & enough)
    return at, mix64(h[at])


class Bloom:
    """Whether a window hash may be one of the benchmark's; two probes of 2 ** BLOOM_BITS bits, behind a smaller table for the first."""

    def __init__(self, hashes: DataFrame):
        """hashes: a column h. The bits are put together on the executors, in rows of 4 KB."""
        mask = (1 << BLOOM_BITS) - 1
        probes = F.explode(F.array(F.col("h").bitwiseAND(mask), F.shiftright("h", BLOOM_BITS).bitwiseAND(mask)))
        cells = hashes.select(probes.alias("cell")).select((F.col("cell") + 1).alias("cell"))
        rows = cells.groupBy(F.bitmap_bucket_number("cell").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("cell")).alias("bits")).collect()
        self.bits = np.zeros(1 << BLOOM_BITS - 3, np.uint8)
        for r in rows:
            part = np.frombuffer(r["bits"], np.uint8)
            self.bits[(r["k"] - 1) * len(part) : r["k"] * len(part)] = part
        self.lead = self.bits.reshape(-1, 8).any(1)  # whether any of 64 bits is set

    def passes(self, h: np.ndarray) -> np.ndarray:
        """The places of the hashes that may be known."""
        mask = np.uint64((1 << BLOOM_BITS) - 1)
        at = np.flatnonzero(self.lead[(h & mask) >> np.uint64(6)])
        for shift in (0, BLOOM_BITS):
            cell = h[at] >> np.uint64(shift) & mask
            at = at[(self.bits[cell >> np.uint64(3)] >> (cell & np.uint64(7)).astype(np.uint8)) & 1 == 1]
        return at


def _slots(t: Layout, at: int, width: int) -> list[int]:
    return [int(v) for v in t.value[at : at + width][t.slot[at : at + width]].view(np.int64)]


def _rows(t: Template, ids: pa.Array, widths: list[tuple[int, int]] | None, bloom: Bloom | None) -> Iterator[pa.RecordBatch]:
    """Rows (id, kind, width, at, place, h, slots) of all windows of an item, or of a document's windows of the given (kind, width) that pass the Bloom table.

    at counts words and place counts tokens, which differ in runs.
    """
    # an item shorter than WIDTH is one window
    every = [(k, n) for k in KINDS for n in range(2 if k == FOLDED else MIN_TOKENS, WIDTH + 1)]
    for kind, width in every if widths is None else widths:
        part = t.layout[kind]
        at, h = windows(part, kind, width)
        if bloom is not None:
            maybe = bloom.passes(h)
            at, h = at[maybe], h[maybe]
        row = np.searchsorted(part.first, at, side="right") - 1
        if widths is None:
            sizes = np.diff(part.first)[row]
            keep = (sizes >= WIDTH) if width == WIDTH else (sizes == width)
            at, h, row = at[keep], h[keep], row[keep]
        if len(at):
            slots = [_slots(part, i, width) for i in at.tolist()]
            yield pa.RecordBatch.from_pydict({
                "id": ids.take(pa.array(row)), "kind": pa.array(np.full(len(at), kind, np.int32)), "width": pa.array(np.full(len(at), width, np.int32)),
                "at": pa.array(part.word[at] - t.words.first[row]), "place": pa.array(at - part.first[row]), "h": pa.array(h.view(np.int64)), "slots": pa.array(slots, pa.list_(pa.int64())),
            })


def _window_table(df: DataFrame, key: str, widths: list[tuple[int, int]] | None, bloom: Bloom | None) -> DataFrame:
    shared = df.sparkSession.sparkContext.broadcast(bloom)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in byte_slices(whole):
                yield from _rows(Template(batch.column("text")), batch.column("id"), widths, shared.value)

    small_batches(df.sparkSession)
    source = df.select(F.col(key).alias("id"), F.col("text").cast("string").alias("text"))
    return source.mapInArrow(run, f"id {df.schema[key].dataType.simpleString()}, kind int, width int, at long, place long, h long, slots array<bigint>")


def matches(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", item: str = "item_id") -> DataFrame:
    """(id, item, kind, at, item_at, place, item_place, pairs): document windows that are item windows up to their slots; pairs are the values of slots, which map one to one within the window."""
    theirs = _window_table(benchmark, item, None, None)
    widths = [(r["kind"], r["width"]) for r in theirs.select("kind", "width").distinct().orderBy("kind", "width").collect()]
    mine = _window_table(docs, key, widths, Bloom(theirs.select("h")))
    t = theirs.select(F.col("id").alias("item"), F.col("h").alias("ih"), F.col("at").alias("item_at"), F.col("place").alias("item_place"), F.col("slots").alias("item_slots"), F.col("width").alias("iw"), F.col("kind").alias("ik"))
    joined = mine.join(t, (F.col("h") == F.col("ih")) & (F.col("width") == F.col("iw")) & (F.col("kind") == F.col("ik")))
    pairs = F.transform(F.array_distinct(F.arrays_zip("slots", "item_slots")), lambda x: F.struct(x["slots"].alias("mine"), x["item_slots"].alias("theirs")))
    same = (F.size("slots") == F.size("item_slots")) & (F.size("pairs") == F.size(F.array_distinct("slots"))) & (F.size("pairs") == F.size(F.array_distinct("item_slots")))
    return joined.withColumn("pairs", pairs).where(same).select("id", "item", "kind", "at", "item_at", "place", "item_place", "pairs")


def _lines(*columns: str) -> Column:
    """What a window counts for: its template's own count, in tokens, and that of all kinds, in words. Folded windows stand at all
    places, so theirs is the latter."""
    line = lambda kind, names: F.struct(kind.alias("line"), *[F.col(n).alias(n.replace("place", "at")) for n in names])
    all_kinds, own = line(F.lit(EVERY), columns), line(F.col("kind"), [c.replace("at", "place") for c in columns])
    return F.inline(F.when(F.col("kind") == FOLDED, F.array(all_kinds)).otherwise(F.array(all_kinds, own)))


def _longest_chain(places: Column) -> Column:
    """The most distinct places in a chain whose neighbours are at most REACH apart."""
    start = F.struct(F.lit(None).cast("long").alias("last"), F.lit(0).alias("n"), F.lit(0).alias("best"))

    def step(acc: Column, x: Column) -> Column:
        n = F.when(x - acc["last"] <= REACH, acc["n"] + 1).otherwise(1)
        return F.struct(x.alias("last"), n.alias("n"), F.greatest(acc["best"], n).alias("best"))

    return F.aggregate(F.array_sort(F.array_distinct(places)), start, step, lambda acc: acc["best"])


def contaminated(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", item: str = "item_id", run: int = RUN) -> DataFrame:
    """(id, items, n_windows) of documents in which a chain holds at least `run` windows of an item, or all of its windows."""
    found = matches(docs, benchmark, key, item).select("id", "item", "pairs", _lines("at", "item_at"))
    items = _window_table(benchmark, item, None, None).select(F.col("id").alias("item"), _lines("at"))
    size = items.groupBy("item", "line").agg(F.countDistinct("at").alias("all"))
    shift = F.col("at") - F.col("item_at")
    # an alignment is as long as the item at most: DRIFT + 1 places of the document for each place of the item
    band = found.withColumn("band", F.explode(F.sequence(shift - DRIFT, shift))).groupBy("id", "item", "line", "band").agg(F.collect_list(F.struct("at", "item_at", "pairs")).alias("windows"))
    bound = band.withColumn("bound", F.array_distinct(F.flatten(F.col("windows.pairs"))))
    other = lambda p, q: (p["mine"] != p["theirs"]) & ((p["mine"] == q["mine"]) != (p["theirs"] == q["theirs"]))
    broken = F.filter("bound", lambda p: F.exists("bound", lambda q: other(p, q)))
    good = bound.withColumn("broken", broken).withColumn("windows", F.filter("windows", lambda w: ~F.arrays_overlap(w["pairs"], F.col("broken"))))
    near = good.select("id", "item", "line", F.least(_longest_chain(F.col("windows.item_at")), _longest_chain(F.col("windows.at"))).alias("n"))
    best = near.groupBy("id", "item", "line").agg(F.max("n").alias("n"))
    enough = best.join(size, ["item", "line"]).where(F.col("n") >= F.least(F.lit(run), F.col("all"))).groupBy("id", "item").agg(F.max("n").alias("n"))
    return enough.groupBy("id").agg(F.concat_ws(",", F.transform(F.array_sort(F.collect_set("item")), lambda x: x.cast("string"))).alias("items"), F.sum("n").cast("long").alias("n_windows"))


def _with_row(docs: DataFrame, p: str) -> DataFrame:
    """docs with {p}row, which tells rows apart by id and text."""
    return docs.withColumn(p + "row", F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), F.xxhash64("text").cast("string")))


def report(docs: DataFrame, benchmark: DataFrame, item: str = "item_id") -> DataFrame:
    """One row a document: whether it is contaminated, by which items, and with how many windows."""
    keyed = _with_row(docs.select("doc_id", "text"), "_")
    hits = contaminated(keyed.select("_row", "text"), benchmark, "_row", item)
    out = keyed.select("doc_id", "_row").join(hits, F.col("_row") == F.col("id"), "left")
    return out.select("doc_id", F.col("id").isNotNull().alias("contaminated"), F.coalesce("items", F.lit("")).alias("items"), F.coalesce("n_windows", F.lit(0)).cast("long").alias("n_windows"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, item: str = "item_id") -> DataFrame:
    """The rows of docs that hold no benchmark item, with the columns of docs."""
    p = fresh_prefix(docs)
    keyed = _with_row(docs, p)
    hits = contaminated(keyed.select(p + "row", "text"), benchmark, p + "row", item).select(F.col("id").alias(p + "hit"))
    return keyed.join(hits, F.col(p + "row") == F.col(p + "hit"), "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])
