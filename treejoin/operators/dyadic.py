"""Descendant join as an equi-join: an ancestor's inside is cut into dyadic blocks, a descendant probes one a scale."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import prefixed


def blocks(lo: Column, hi: Column, scales: int) -> Column:
    """The canonical dyadic blocks (scale, block) of the positions lo to hi - 1; at most two a scale."""

    def at(j: Column) -> Column:
        unit = F.call_function("shiftleft", F.lit(1).cast("long"), j)
        first, last = F.call_function("shiftright", lo + unit - 1, j), F.call_function("shiftright", hi, j)
        odd = lambda x: x % 2 == 1
        left = F.when(odd(first) & (first < last), first)
        right = F.when(odd(last) & (first + first % 2 < last), last - 1)
        return F.array(F.struct(j.alias("scale"), left.alias("block")), F.struct(j.alias("scale"), right.alias("block")))

    every = F.flatten(F.transform(F.sequence(F.lit(0), F.lit(scales)), at))
    return F.filter(every, lambda x: x["block"].isNotNull())


def dyadic_pairs(anc: DataFrame, desc: DataFrame, scales: int | None = None) -> DataFrame:
    """All ancestor-descendant pairs, each once."""
    if scales is None:
        top = anc.agg(F.max("e")).first()[0] or 1
        scales = int(top).bit_length()
    a = anc.where("s < e").withColumn("_b", F.explode(blocks(F.col("s") + 1, F.col("e"), scales)))
    a = prefixed(a.select(*anc.columns, F.col("_b.scale").alias("_scale"), F.col("_b.block").alias("_block")), "a_")
    used = sorted(r[0] for r in a.select("a__scale").distinct().collect())  # at most 64 numbers
    d = desc.withColumn("_scale", F.explode(F.lit(used).cast("array<int>")))
    d = prefixed(d.withColumn("_block", F.call_function("shiftright", F.col("s"), F.col("_scale"))), "d_")
    on = (F.col("doc") == F.col("_doc")) & (F.col("a__scale") == F.col("d__scale")) & (F.col("a__block") == F.col("d__block"))
    return a.join(d.withColumnRenamed("doc", "_doc"), on).drop("_doc", "a__scale", "a__block", "d__scale", "d__block")
