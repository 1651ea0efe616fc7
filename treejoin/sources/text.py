"""Line and word trees of texts, turn trees of conversations and nested time ranges of events; DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

_long = lambda c: c.cast("long")


def encode_text(df: DataFrame, doc: str = "doc_id", text: str = "text", keep: tuple[str, ...] = ()) -> dict[str, DataFrame]:
    """doc > line > word as lists (doc, s, e, level, ..., keep): positions are closed forms of line and word counts.

    Lines are split at line feeds, words at blanks; a word has text, a line its number. A text is one flat array of line marks
    and words; what stands at place p in line j starts at p + j + 1.
    """
    words = lambda x: F.filter(F.split(x, " "), lambda w: w != "")
    base = df.select(_long(F.col(doc)).alias("doc"), *keep, F.split(F.coalesce(F.col(text), F.lit("")), "\n").alias("_lines"))
    counted = base.withColumn("_sizes", F.transform("_lines", lambda x: F.size(words(x))))
    total = F.aggregate("_sizes", F.lit(0), lambda a, x: a + x)
    docs = counted.select("doc", F.lit(1).cast("long").alias("s"), _long(2 * F.size("_lines") + total + 2).alias("e"), F.lit(1).alias("level"), *keep)
    none = F.lit(None)
    token = lambda j, w, n: F.struct((j + 1).alias("line"), w.cast("string").alias("text"), n.cast("int").alias("n"))
    of_line = lambda x, j: F.concat(F.array(token(j, none, F.size(words(x)))), F.transform(words(x), lambda w: token(j, w, none)))
    flat = base.select("doc", *keep, F.posexplode(F.flatten(F.transform("_lines", of_line))).alias("_p", "_t"))
    at = _long(F.col("_p") + F.col("_t.line") + 1)
    line = flat.where(F.col("_t.text").isNull()).select("doc", at.alias("s"), _long(at + F.col("_t.n") + 1).alias("e"), F.lit(2).alias("level"), F.col("_t.line").alias("line"), *keep)
    word = flat.where(F.col("_t.text").isNotNull()).select("doc", at.alias("s"), at.alias("e"), F.lit(3).alias("level"), F.col("_t.text").alias("text"), F.col("_t.line").alias("line"), *keep)
    return {"doc": docs, "line": line, "word": word}


def encode_turns(df: DataFrame) -> dict[str, DataFrame]:
    """conversation > turn > line > word; each turn is a text tree shifted behind the ones before it.

    Rows that repeat a turn's number are turns of their own, in the order of their texts' hashes.
    """
    lines = F.split(F.coalesce("text", F.lit("")), "\n")
    per_turn = 2 * F.size(lines) + F.size(F.filter(F.flatten(F.transform(lines, lambda x: F.split(x, " "))), lambda w: w != "")) + 2
    order = Window.partitionBy("conv_id").orderBy("turn", F.xxhash64("text")).rowsBetween(Window.unboundedPreceding, -1)
    sized = df.withColumn("_size", _long(per_turn))
    sized = sized.withColumn("_base", 1 + F.coalesce(F.sum("_size").over(order), F.lit(0)))
    shifted = {}
    for name, part in encode_text(sized, "conv_id", "text", ("turn", "_base")).items():
        moved = part.withColumns({"s": F.col("s") + F.col("_base"), "e": F.col("e") + F.col("_base"), "level": F.col("level") + 1})
        shifted["turn" if name == "doc" else name] = moved.drop("_base")
    conv = sized.groupBy(_long(F.col("conv_id")).alias("doc")).agg(F.lit(1).cast("long").alias("s"), (2 + F.sum("_size")).alias("e")).withColumn("level", F.lit(1))
    return shifted | {"conv": conv}


def _nested(df: DataFrame, groups: list[str], names: list[str]) -> dict[str, DataFrame]:
    """Regions of user > groups... > event, events in time order; every group takes a start and an end token."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    df = df.withColumn("_i", F.row_number().over(order))
    changed = F.lit(False)
    for k, g in enumerate(groups):
        changed = changed | ~F.col(g).eqNullSafe(F.lag(g).over(order))
        df = df.withColumn(f"_g{k}", _long(F.sum(changed.cast("int")).over(upto)))  # groups of this level opened so far
    opened = sum((F.col(f"_g{k}") for k in range(len(groups))), F.lit(0))
    depth = len(groups) + 1
    # before an event: the user's token, all open tokens of groups up to now, their closes but for the open ones, and events
    at = _long(1 + opened + (opened - len(groups)) + 2 * F.col("_i") - 1)
    df = df.withColumn("s", at).withColumn("e", at + 1)
    out = {"event": df.select(_long(F.col("user_id")).alias("doc"), "s", "e", F.lit(depth + 1).alias("level"), "event_id", "event_type", "value", *groups)}
    for k in range(len(groups)):
        inside = len(groups) - k
        part = df.groupBy("user_id", *[f"_g{j}" for j in range(k + 1)], *groups[: k + 1]).agg(F.min("s").alias("lo"), F.max("e").alias("hi"))
        out[names[k]] = part.select(_long(F.col("user_id")).alias("doc"), (F.col("lo") - inside).alias("s"), (F.col("hi") + inside).alias("e"), F.lit(k + 2).alias("level"), *groups[: k + 1])
    user = df.groupBy("user_id").agg(F.max("e").alias("hi"))
    out["user"] = user.select(_long(F.col("user_id")).alias("doc"), F.lit(1).cast("long").alias("s"), (F.col("hi") + len(groups) + 1).alias("e"), F.lit(1).alias("level"))
    return out


def encode_events(events: DataFrame) -> dict[str, DataFrame]:
    """user > day > hour > event."""
    df = events.withColumns({"day": F.date_trunc("day", "ts"), "hour": F.date_trunc("hour", "ts")})
    return _nested(df, ["day", "hour"], ["day", "hour"])


def encode_sessions(events: DataFrame, gaps: tuple[int, int] = (21600, 3600)) -> dict[str, DataFrame]:
    """user > session (wide gap) > session (narrow gap) > event; a session's number counts from 1 for each user."""
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    seconds = F.unix_micros(F.col("ts").cast("timestamp"))
    df = events.withColumn("_t", seconds)
    for name, gap in zip(("outer", "inner"), gaps, strict=True):
        fresh = F.coalesce(F.col("_t") - F.lag("_t").over(order) > gap * 1_000_000, F.lit(True)).cast("int")
        df = df.withColumn(name, _long(F.sum(fresh).over(order.rowsBetween(Window.unboundedPreceding, 0))))
    return _nested(df, ["outer", "inner"], ["outer", "inner"])


def postings(nodes: DataFrame) -> DataFrame:
    """An inverted index: (word, doc, s, level), ranged and sorted by word, document and position."""
    words = nodes.where(F.col("text").isNotNull()).select(F.col("text").alias("word"), "doc", "s", "level")
    return words.repartitionByRange("word", "doc", "s").sortWithinPartitions("word", "doc", "s")
