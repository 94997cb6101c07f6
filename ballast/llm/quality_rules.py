"""Quality rules by distribution divergence, native expressions only.

A document's character-class histogram and its histogram of common function words are compared with
those of its language by the Jensen-Shannon distance. A language's reference is the exact median, bin by
bin, of the shares (in thousandths) of all its documents that pass the minimum length, scaled to sum to
one; a median stays put as long as most documents are sound, however often some are copied.

Defined results: null or empty text has no words and fails the base rule; null and unknown languages
share one reference and are not tested on common words; a language without any document of the minimum
length has no reference and its documents get the base verdict; repeated rows each keep their own verdict.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ident, stored, words

#: The most frequent function words of each language, counted as written in lower case.
FUNCTION_WORDS = {
    "en": "the of and to in is it that was for with as on be at by".split(),
    "de": "der die und den in von zu mit sich auf für ist im dem nicht ein".split(),
    "fr": "de la le et les des en un une du que qui dans pour au est".split(),
    "es": "de la que el en y a los se del las por un con no una".split(),
}
BINS = 16
#: Character classes beside white space; what none of them takes (small letters, other scripts) is the last class.
CLASSES = [r"[A-Z]+", r"[0-9]+", r"[.,;:'\"()?-]+", r"[!#$%&*+/<=>@\[\\\]^_`{|}~]+"]
SYMBOLS = "#*$%&|<>"
SCALE = 1000


@dataclass(frozen=True)
class Limits:
    """min_words: fewer fail the base rule, and no reference counts them. max_repeat_pct: most words in repeated windows.

    A document is rejected whose Jensen-Shannon distance (base 2, so 0 to 1) from its language is over
    base + slack / sqrt(n_words): the share of a short text that chance or one long number takes is larger."""

    min_words: int = 50
    max_repeat_pct: int = 50
    class_base: float = 0.08
    class_slack: float = 1.7
    word_base: float = 0.12
    word_slack: float = 1.55


def _repeat_words(ws: Column, hs: Column) -> Column:
    """Words that lie in a 3-word window found twice or more."""
    order = F.sort_array(F.transform(hs, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

    def starts(s: Column) -> Column:
        same = lambda x, k: F.coalesce(F.get(s, k)["h"] == x["h"], F.lit(False))
        return F.sort_array(F.transform(F.filter(s, lambda x, k: same(x, k - 1) | same(x, k + 1)), lambda x: x["i"]))

    def covered(p: Column) -> Column:
        gaps = F.transform(p, lambda x, k: F.least(F.lit(3), F.coalesce(F.get(p, k + 1) - x, F.lit(3))))
        return F.aggregate(gaps, F.lit(0).cast("long"), lambda a, g: a + g)

    # a one-element transform binds a computed array to a name, so that it is computed once
    let = lambda value, body: F.get(F.transform(F.array(value), body), F.lit(0))
    return F.when(F.size(F.array_distinct(hs)) == F.size(hs), F.lit(0).cast("long")).otherwise(let(order, lambda s: let(starts(s), covered)))


def with_counts(docs: DataFrame, keep: list[str]) -> DataFrame:
    """`row` (the columns to keep) beside the base counts and both histograms of each document."""
    lang = F.when(F.col("lang").isin(*FUNCTION_WORDS), F.col("lang")).otherwise(F.lit("other"))
    row = F.struct(*[F.col(ident(c)) for c in keep]).alias("row")
    df = docs.select(row, F.coalesce("text", F.lit("")).alias("t"), lang.alias("g"), words(F.col("text")).alias("w"))
    n = F.size("w")
    windows = F.slice(F.transform("w", lambda w, i: F.xxhash64(w, F.get("w", i + 1), F.get("w", i + 2))), F.lit(1), F.greatest(n - 2, F.lit(0)))
    lines = F.filter(F.split("t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    less = lambda pattern: F.length("t") - F.length(F.regexp_replace("t", pattern, ""))
    df = df.select(
        "row", "g", "w", windows.alias("hs"), lines.alias("lines"), F.length("t").alias("chars"), F.length(F.array_join("w", "")).alias("word_chars"),
        less(f"[{SYMBOLS}]+").alias("n_symbols"), F.array(*[less(c) for c in CLASSES]).alias("some"), F.concat(F.lit(" "), F.array_join("w", "  "), F.lit(" ")).alias("spaced"),
    )
    kth = lambda k: F.concat(F.lit(" "), F.coalesce(*[F.when(F.col("g") == g, F.lit(listed[k])) for g, listed in FUNCTION_WORDS.items()], F.lit("the")), F.lit(" "))
    found = [((F.octet_length("spaced") - F.octet_length(F.replace(F.col("spaced"), kth(k)))) / F.octet_length(kth(k))).cast("long") for k in range(BINS)]
    df = df.select(
        "row", "g",
        F.size("w").cast("long").alias("n_words"),
        F.col("word_chars").cast("long"),
        F.col("n_symbols").cast("long"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        _repeat_words(F.col("w"), F.col("hs")).alias("n_repeat_words"),
        F.concat("some", F.array(F.col("chars") - F.col("word_chars"))).alias("some"), "chars",
        F.array(*found).alias("found"),
    )
    rest = lambda a, total: F.concat(a, F.array(total - _sum(a))).cast("array<bigint>")
    cw = F.when(F.col("g") != "other", rest(F.col("found"), F.col("n_words")))
    return df.withColumns({"cls": rest(F.col("some"), F.col("chars")), "cw": cw}).drop("some", "found")


def _sum(a: Column) -> Column:
    return F.aggregate(a, F.lit(0).cast("long"), lambda s, x: s + x)


def references(counted: DataFrame, limits: Limits) -> DataFrame:
    """One row per language group, five at most: q_cls and q_cw, the median shares scaled to sum to one."""
    share = lambda a, total: F.transform(a, lambda x: F.floor(F.lit(SCALE) * x / total).cast("long"))
    shares = F.concat(share(F.col("cls"), F.col("chars")), F.coalesce(share(F.col("cw"), F.col("n_words")), F.array().cast("array<bigint>")))
    both = counted.select("g", F.when(F.col("n_words") >= limits.min_words, shares).alias("v"))
    counts = both.select("g", F.posexplode_outer("v").alias("b", "v")).groupBy("g", "b", "v").count().filter(F.col("b").isNotNull())
    running = counts.selectExpr("g", "b", "v", "sum(count) over (partition by g, b order by v) as upto", "sum(count) over (partition by g, b) as total")
    median = running.filter(F.col("upto") * 2 >= F.col("total")).groupBy("g", "b").agg(F.min("v").alias("v"))
    k = len(CLASSES) + 2
    arrays = median.groupBy("g").agg(F.transform(F.sort_array(F.collect_list(F.struct("b", "v"))), lambda x: x["v"]).alias("v"))
    arrays = arrays.select("g", F.slice("v", 1, k).alias("a"), F.slice("v", k + 1, BINS + 1).alias("b")).withColumns({"sa": _sum(F.col("a")), "sb": _sum(F.col("b"))})
    scaled = lambda a, total: F.transform(a, lambda x: x / F.greatest(total, F.lit(1)))
    return arrays.select("g", scaled(F.col("a"), F.col("sa")).alias("q_cls"), scaled(F.col("b"), F.col("sb")).alias("q_cw"))


def js_distance(p: Column, q: Column) -> Column:
    """Jensen-Shannon distance, base 2, of two arrays that each sum to one."""
    half = lambda x, y: F.when(x > 0, x * F.log2(2 * x / (x + y))).otherwise(F.lit(0.0))
    terms = F.zip_with(p, q, lambda x, y: half(x, y) + half(y, x))
    return F.sqrt(F.greatest(F.lit(0.0), F.aggregate(terms, F.lit(0.0), lambda s, x: s + x) / 2))


def judge(docs: DataFrame, keep: list[str] | None = None, limits: Limits = Limits()) -> DataFrame:
    """docs (text and lang, and whatever else) as struct `row` of the columns to keep (None: all), beside n_words, word_chars,
    n_symbols, n_dup_lines, n_repeat_words, base_failed, class_distance, word_distance and kept.

    The counts are made once and stored; the references come from the stored table."""
    counted = stored(with_counts(docs, docs.columns if keep is None else keep), "rule-counts")
    ref = F.broadcast(references(counted, limits))  # five rows at most
    part = lambda a, n: F.transform(a, lambda x: x / F.greatest(n, F.lit(1)))
    df = counted.join(ref, "g", "left").withColumns({
        "base_failed": (F.col("n_words") < limits.min_words) | (100 * F.col("n_repeat_words") > limits.max_repeat_pct * F.col("n_words")),
        "class_distance": js_distance(part(F.col("cls"), F.col("chars")), F.col("q_cls")),
        "word_distance": js_distance(part(F.col("cw"), F.col("n_words")), F.col("q_cw")),
    })
    noise = F.sqrt(F.greatest(F.col("n_words"), F.lit(1)).cast("double"))
    far = (F.col("class_distance") > limits.class_base + limits.class_slack / noise) | (F.col("word_distance") > limits.word_base + limits.word_slack / noise)
    far = (F.col("n_words") >= limits.min_words) & F.coalesce(far, F.col("class_distance") > limits.class_base + limits.class_slack / noise, F.lit(False))
    return df.withColumn("kept", ~F.col("base_failed") & ~far).drop("g", "cls", "cw", "chars", "q_cls", "q_cw")
