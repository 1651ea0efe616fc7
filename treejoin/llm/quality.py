"""Quality rules by distribution divergence, with DataFrame functions only.

A document's character-class histogram and its histogram over the common words of its language are compared with language
references by Jensen-Shannon distance. The references are fixed and don't depend on the input: character shares of edited
prose, and common words in order of frequency, whose shares follow Zipf's law. References for other languages or domains
are a parameter. Words are compared lower-cased and without punctuation at their ends.

Cases: null or empty text has no words and fails the base rule. A null or unlisted language is compared with the mean
character reference only. Repeated rows are judged row by row. An empty table gives an empty result. Other columns of the
input, whatever their names, pass through `filter_documents` untouched.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD_GAP, fresh_prefix

# Frequent words of four languages, the most frequent first.
COMMON_WORDS = {
    "en": "the of and to a in is that for it on was with be as by are this at from i you he not have his but or they which we an all were had one there has will their if her she would what",
    "de": "der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als auch es an werden aus er hat dass sie nach wird bei einer um am sind noch wie einem über einen so zum war haben",
    "fr": "de la le et les des en un du une que est pour qui dans a par plus pas au sur ne se ce il sont avec son ont mais comme ou si leur cette aux ses nous on été même fait elle sa lui",
    "es": "de la que el en y a los se las del un por con no una su para es al lo como más o pero sus le ha me si sin sobre este ya entre cuando todo esta ser son dos también fue había",
}
# Shares of upper-case letters, digits, white space, punctuation, symbols and the rest in edited prose.
CHAR_CLASSES = ("upper", "digit", "gap", "mark", "symbol", "rest")
CHAR_SHARES = {
    "en": (0.03, 0.005, 0.17, 0.025, 0.0, 0.77),
    "de": (0.055, 0.005, 0.145, 0.025, 0.0, 0.77),
    "fr": (0.025, 0.005, 0.165, 0.035, 0.0, 0.77),
    "es": (0.025, 0.005, 0.165, 0.025, 0.0, 0.78),
}
SYMBOLS = r"[^#*$%&|<>]+"
MARKS = ".,;:!?'\"()-"
_CODES = "".join(map(chr, range(48, 123)))  # one character for each common word, but the first


def zipf_shares(words: int, top: float = 0.11) -> list[float]:
    """Shares of the words of ranks 1, 2, ...: top / (rank + 1)."""
    return [top / (rank + 1) for rank in range(1, words + 1)]


def fixed_references() -> dict:
    """By language the common words, their shares and the shares of the character classes."""
    lists = {k: v.split() for k, v in COMMON_WORDS.items()}
    return {k: {"list": v, "words": zipf_shares(len(v)), "chars": list(CHAR_SHARES[k])} for k, v in lists.items()}


@dataclass(frozen=True)
class QualityRules:
    """Thresholds and the lengths under which a histogram isn't judged.

    max_char_distance is a Jensen-Shannon distance (base 2, 0 to 1); max_word_share is a share of the distance that a text
    without any common word of its language has.
    """

    max_char_distance: float = 0.18
    max_word_share: float = 0.9
    min_chars: int = 200
    min_words: int = 60
    base_min_words: int = 50
    base_max_repeat_pct: int = 50


def _kept_length(text: Column, drop: str) -> Column:
    return F.char_length(F.regexp_replace(text, drop, "")).cast("long")


def _by_language(p: str, references: dict, value, other: Column) -> Column:
    out = other
    for k, v in references.items():
        out = F.when(F.col(p + "lang") == k, value(v)).otherwise(out)
    return out


def _strings(values: list[str]) -> Column:
    return F.array(*map(F.lit, values)) if values else F.array().cast("array<string>")


def _numbers(values: list[float]) -> Column:
    return F.array(*[F.lit(float(x)) for x in values]) if values else F.array().cast("array<double>")


def _histograms(docs: DataFrame, p: str, references: dict, text: str, lang: str) -> DataFrame:
    """Adds {p}words, {p}lang, the counts of the character classes and {p}hits, the counts of the common words."""
    t = F.col(p + "text")
    out = docs.withColumn(p + "text", F.coalesce(F.col(text).cast("string"), F.lit("")))
    out = out.withColumn(p + "lang", F.when(F.col(lang).isin(list(references)), F.col(lang)).otherwise(F.lit("other")))
    out = out.withColumn(p + "words", F.array_remove(F.split(t, WORD_GAP), ""))
    every = sorted({w for v in references.values() for w in v["list"]})
    out = out.withColumns(
        {
            p + "listed": _by_language(p, references, lambda v: _strings(v["list"]), _strings([])),
            p + "n_chars": F.char_length(t).cast("long"),
            p + "word_chars": F.char_length(F.array_join(p + "words", "")).cast("long"),
            p + "upper": _kept_length(t, r"[^\p{Lu}]+"),
            p + "digit": _kept_length(t, r"[^0-9]+"),
            p + "mark": _kept_length(t, r"""[^.,;:!?'"()\-]+"""),
            p + "symbol": _kept_length(t, SYMBOLS),
            p + "found": F.filter(F.transform(p + "words", lambda w: F.lower(F.btrim(w, F.lit(MARKS)))), lambda w: w.isin(every)),
        }
    )
    # one character a common word, so that counting is cutting a string
    coded = F.array_join(F.transform(p + "found", lambda w: F.substring(F.lit(" " + _CODES), F.array_position(p + "listed", w) + 1, F.lit(1))), "")
    out = out.withColumn(p + "coded", coded)
    left = lambda i: F.char_length(F.translate(p + "coded", _CODES[i], ""))
    width = max([len(v["list"]) for v in references.values()], default=0)
    hits = F.array(*[F.char_length(p + "coded") - left(i) for i in range(width)]) if width else F.array().cast("array<int>")
    return out.withColumns(
        {
            p + "gap": F.col(p + "n_chars") - F.col(p + "word_chars"),
            p + "rest": F.col(p + "word_chars") - F.col(p + "upper") - F.col(p + "digit") - F.col(p + "mark") - F.col(p + "symbol"),
            p + "hits": F.slice(hits, F.lit(1), F.size(p + "listed")),
        }
    )


def _distance(p: Column, q: Column) -> Column:
    """Jensen-Shannon distance, base 2, of two arrays of shares of one length."""
    term = lambda a, b: F.when(a > 0, a * F.log2(2 * a / (a + b))).otherwise(0.0)
    total = F.aggregate(F.zip_with(p, q, lambda a, b: term(a, b) + term(b, a)), F.lit(0.0), lambda s, x: s + x)
    return F.sqrt(F.greatest(total / 2, F.lit(0.0)))


def _plain_distance(p: list[float], q: list[float]) -> float:
    term = lambda a, b: a * math.log2(2 * a / (a + b)) if a > 0 else 0.0
    return math.sqrt(max(sum(term(a, b) + term(b, a) for a, b in zip(p, q, strict=True)) / 2, 0.0))


def _with_rest(shares: Column) -> Column:
    """Shares and what they leave of 1."""
    return F.concat(shares, F.array(F.greatest(F.lit(0.0), 1.0 - F.aggregate(shares, F.lit(0.0), lambda s, x: s + x))))


def _repeat_words(docs: DataFrame, p: str) -> DataFrame:
    """Adds {p}n_repeat: the words covered by a 3-word window found twice or more in the text."""
    n, w, g = (F.col(p + x) for x in ("n_words", "words", "grams"))
    docs = docs.withColumn(
        p + "grams",
        F.when(n >= 3, F.transform(F.sequence(F.lit(0), n.cast("int") - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))).otherwise(F.array().cast("array<bigint>")),
    )
    pairs = F.transform(g, lambda h, i: F.struct(h.alias("h"), i.alias("i")))
    docs = docs.withColumn(p + "tagged", F.when(F.size(F.array_distinct(g)) < F.size(g), F.sort_array(pairs)).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")))
    t = F.col(p + "tagged")
    again = lambda x, k: (F.get(t, k - 1)["h"] == x["h"]) | F.coalesce(F.get(t, k + 1)["h"] == x["h"], F.lit(False))
    docs = docs.withColumn(p + "at", F.sort_array(F.transform(F.filter(t, again), lambda x: x["i"])))
    at = F.col(p + "at")
    covered = F.aggregate(F.transform(at, lambda x, k: F.least(F.lit(3), F.coalesce(F.get(at, k + 1) - x, F.lit(3)))), F.lit(0).cast("long"), lambda a, x: a + x)
    return docs.withColumn(p + "n_repeat", covered)


def score_documents(docs: DataFrame, rules: QualityRules = QualityRules(), references: dict | None = None, text: str = "text", lang: str = "lang", prefix: str | None = None) -> tuple[DataFrame, str]:
    """docs with the base counts, both distances and the verdict, all under a prefix that no input column has."""
    references = fixed_references() if references is None else references
    p = prefix or fresh_prefix(docs)
    out = _histograms(docs, p, references, text, lang)
    out = out.withColumn(p + "n_words", F.size(p + "words").cast("long"))
    out = _repeat_words(out, p)
    lines = F.filter(F.split(F.col(p + "text"), "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    out = out.withColumn(p + "lines", lines)
    k = max(len(references), 1)
    mean = [sum(v["chars"][i] for v in references.values()) / k for i in range(len(CHAR_CLASSES))]
    size = F.greatest(F.col(p + "n_chars"), F.lit(1))
    mine = F.array(*[F.col(p + c) / size for c in CHAR_CLASSES])
    out = out.withColumn(p + "char_distance", _distance(mine, _by_language(p, references, lambda v: _numbers(v["chars"]), _numbers(mean))))
    whole = lambda v: _numbers([*v["words"], max(0.0, 1.0 - sum(v["words"]))])
    theirs = _by_language(p, references, whole, _numbers([1.0]))
    words = F.transform(p + "hits", lambda x: x / F.greatest(F.col(p + "n_words"), F.lit(1)))
    out = out.withColumn(p + "word_distance", _distance(_with_rest(words), theirs))
    none = lambda v: rules.max_word_share * _plain_distance([0.0] * len(v["words"]) + [1.0], [*v["words"], max(0.0, 1.0 - sum(v["words"]))])
    far = _by_language(p, references, lambda v: F.lit(none(v)), F.lit(0.0))
    base = (F.col(p + "n_words") < rules.base_min_words) | (100 * F.col(p + "n_repeat") > rules.base_max_repeat_pct * F.col(p + "n_words"))
    odd_chars = (F.col(p + "n_chars") >= rules.min_chars) & (F.col(p + "char_distance") > rules.max_char_distance)
    odd_words = (F.col(p + "n_words") >= rules.min_words) & (F.col(p + "lang") != "other") & (far > 0) & (F.col(p + "word_distance") > far)
    return out.withColumns({p + "base_failed": base, p + "kept": ~base & ~odd_chars & ~odd_words}), p


def digest(docs: DataFrame, rules: QualityRules = QualityRules(), references: dict | None = None) -> DataFrame:
    """One row a document: id, base counts, distances and verdict."""
    out, p = score_documents(docs.select("doc_id", "text", "lang"), rules, references)
    c = lambda x: F.col(p + x)
    return out.select(
        "doc_id",
        c("n_words").alias("n_words"),
        c("word_chars").alias("word_chars"),
        c("symbol").alias("n_symbols"),
        (F.size(c("lines")) - F.size(F.array_distinct(c("lines")))).cast("long").alias("n_dup_lines"),
        c("n_repeat").alias("n_repeat_words"),
        c("base_failed").alias("base_failed"),
        c("kept").alias("kept"),
        F.round(c("char_distance"), 4).alias("char_distance"),
        F.round(c("word_distance"), 4).alias("word_distance"),
    )


def filter_documents(docs: DataFrame, rules: QualityRules = QualityRules(), references: dict | None = None) -> DataFrame:
    """The rows of docs that the rules keep, with the columns of docs."""
    out, p = score_documents(docs, rules, references)
    # Filters aren't pushed below a projection that isn't deterministic; there, each use would hold a copy of its expressions.
    out = out.withColumn(p + "verdict", F.when(F.monotonically_increasing_id() >= 0, F.col(p + "kept")))
    return out.where(F.col(p + "verdict")).select(*[F.col(f"`{c}`") for c in docs.columns])
