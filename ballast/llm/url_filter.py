"""URL filters: rules by host and path, and for the rest a character language-model ratio, native expressions only.

Two variable-order Markov models over the characters of host and path, one of URLs that rules allow and one
of those they block, each by Witten-Bell smoothing from the uniform distribution over the alphabet up to the
longest context seen: a character's order is two where its context was seen, else one or none. A URL's score is the mean log-ratio by
character. A fifth of the ruled URLs (by a hash of the URL, so that copies stay together) is held out of the models; the threshold lies
between the two classes' mean scores over these, in proportion to their spread. Where that leaves a class out, all ruled URLs serve both.

The alphabet has a fixed number of symbols and contexts have at most two characters, so the model has at most
ALPHABET ** 3 entries whatever the corpus; it is one array, indexed by symbols, made and stored once and given to every row by a scalar
subquery.

Defined results: null and URLs without `://` have empty host and path and no rule; an empty host and path scores 0;
where no rule allows or none blocks anything, there is no model and the rest is allowed; repeated URLs get
the same verdict; the model counts every row.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii, packed, stored

#: Symbols of the model; any other character is the last symbol.
SYMBOLS = "abcdefghijklmnopqrstuvwxyz0123456789./-_"
ALPHABET = len(SYMBOLS) + 2  # one for other characters, one before the start
#: One in so many ruled URLs is held out of the models.
HELD_OUT = 5


@dataclass(frozen=True)
class Rule:
    """Fits host and all its subdomains where the URL's path starts with path. A dot-less host is a top-level domain."""

    host: str
    path: str
    verdict: str

    @property
    def name(self) -> str:
        return f"{self.host}{self.path}"


@dataclass(frozen=True)
class Rules:
    rules: list[Rule] = field(default_factory=list)

    @staticmethod
    def parse(lines: list[str]) -> Rules:
        """Each line: `allow` or `block`, then host and path, such as `block net/es/`."""
        found = []
        for line in lines:
            verdict, place = line.split()
            host, slash, path = place.partition("/")
            found.append(Rule(host, slash + path, verdict))
        return Rules(sorted(found, key=lambda r: (-len(r.name), r.name)))


def host_of(url: Column) -> Column:
    return F.coalesce(lower_ascii(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*(/[^?#]*)", 1), F.lit(""))


def with_rule(df: DataFrame, rules: Rules) -> DataFrame:
    """df (host, path) with rule, the longest that fits (null: none), and ruled, its verdict."""

    def fits(r: Rule) -> Column:
        place = (F.col("host") == r.host) | F.endswith(F.col("host"), F.lit("." + r.host))
        return place & F.startswith(F.col("path"), F.lit(r.path))

    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r in reversed(rules.rules):
        rule, verdict = F.when(fits(r), F.lit(r.name)).otherwise(rule), F.when(fits(r), F.lit(r.verdict)).otherwise(verdict)
    return df.withColumns({"rule": rule, "ruled": verdict})


def _codes(text: Column) -> Column:
    """Symbols 1 to ALPHABET - 1 of each character; 0 stands before the start."""
    chars = F.filter(F.split(text, ""), lambda c: c != "")
    return F.transform(chars, lambda c: F.when(F.instr(F.lit(SYMBOLS), c) > 0, F.instr(F.lit(SYMBOLS), c)).otherwise(F.lit(ALPHABET - 1)))


def _trigrams(text: Column) -> Column:
    """For each character one number: two symbols before it, then its own, as digits to the base ALPHABET."""
    codes = F.concat(F.array(F.lit(0), F.lit(0)), _codes(text))

    def each(c: Column) -> Column:
        return F.transform(F.slice(c, F.lit(3), F.greatest(F.size(c) - 2, F.lit(0))), lambda x, i: F.get(c, i) * (ALPHABET * ALPHABET) + F.get(c, i + 1) * ALPHABET + x)

    return F.get(F.transform(F.array(codes), each), F.lit(0))


def model(ruled: DataFrame) -> DataFrame:
    """One row with one array: at each trigram's number, log P(char | context) if allowed less the same if blocked."""
    a = ALPHABET
    seen = ruled.filter(F.col("ruled").isNotNull()).select("ruled", F.explode("grams").alias("k"))
    c3 = seen.groupBy("ruled", "k").agg(F.count("*").alias("c3"))
    # every trigram under both classes, seen or not: a bounded grid
    grid = ruled.sparkSession.range(0, a**3).select(F.col("id").cast("int").alias("k"), F.explode(F.array(F.lit("allow"), F.lit("block"))).alias("ruled"))
    g = grid.join(c3, ["ruled", "k"], "left").select("ruled", "k", (F.col("k") % (a * a)).alias("k2"), (F.col("k") % a).alias("k1"), F.coalesce("c3", F.lit(0)).alias("c3"))
    g = g.withColumn("h3", F.floor(F.col("k") / a)).withColumn("h2", F.floor(F.col("k2") / a))
    distinct = lambda c, by: f"sum(cast({c} > 0 as int)) over (partition by {by})"
    g = g.selectExpr("*", "sum(c3) over (partition by ruled, k2) c2", "sum(c3) over (partition by ruled, k1) c1", "sum(c3) over (partition by ruled, h3) n3", f"{distinct('c3', 'ruled, h3')} t3")
    # lower orders are read off the rows of the grid that stand for them: one row in `a` (or `a * a`) each
    g = g.selectExpr("*", f"sum(case when k < {a * a} then c2 end) over (partition by ruled, h2) n2", f"sum(case when k < {a * a} and c2 > 0 then 1 else 0 end) over (partition by ruled, h2) t2")
    g = g.selectExpr("*", f"sum(case when k < {a} then c1 end) over (partition by ruled) n1", f"sum(case when k < {a} and c1 > 0 then 1 else 0 end) over (partition by ruled) t1")
    p1 = (F.col("c1") + F.col("t1") / F.lit(float(a - 1))) / F.nullif(F.col("n1") + F.col("t1"), F.lit(0))
    g = g.withColumn("p1", p1)
    g = g.withColumn("p2", F.when(F.col("n2") > 0, (F.col("c2") + F.col("t2") * F.col("p1")) / (F.col("n2") + F.col("t2"))).otherwise(F.col("p1")))
    g = g.withColumn("p3", F.when(F.col("n3") > 0, (F.col("c3") + F.col("t3") * F.col("p2")) / (F.col("n3") + F.col("t3"))).otherwise(F.col("p2")))
    ratio = g.groupBy("k").agg(F.max(F.when(F.col("ruled") == "allow", F.ln("p3"))).alias("y"), F.max(F.when(F.col("ruled") == "block", F.ln("p3"))).alias("n"))
    ordered = ratio.agg(F.sort_array(F.collect_list(F.struct("k", (F.col("y") - F.col("n")).alias("v")))).alias("s"))
    return ordered.select(F.transform("s", lambda x: F.coalesce(x["v"], F.lit(0.0))).alias("ratios"))


def judge_urls(pages: DataFrame, rules: Rules) -> DataFrame:
    """`row` (all columns of pages) beside host, path, rule, score, threshold and verdict."""
    url = F.col("url")
    df = with_rule(packed(pages, host=host_of(url), path=path_of(url)), rules)
    place = F.concat("host", lower_ascii(F.col("path")))
    grams = _trigrams(place)
    held = F.pmod(F.conv(F.substring(F.md5(place), 1, 8), 16, 10).cast("long"), F.lit(HELD_OUT)) == 0
    # whether a class is wholly in or out of the models' part: a row a class and part
    parts = df.filter("ruled is not null").groupBy("ruled").agg(F.count_if(held).alias("out"), F.count_if(~held).alias("within"))
    few = stored(parts.agg((F.coalesce(F.min(F.least("out", "within")), F.lit(0)) == 0).alias("few")), "url-parts")
    of_models, of_threshold = ~held | few.scalar(), held | few.scalar()
    made = stored(model(df.filter(of_models).select("ruled", grams.alias("grams"))), "url-model")

    def scored(frame: DataFrame) -> DataFrame:
        ratios = made.scalar()
        total = F.aggregate("grams", F.lit(0.0), lambda s, k: s + F.get(F.col("ratios"), k))
        frame = frame.withColumns({"grams": grams, "ratios": ratios})
        return frame.withColumn("score", F.when(F.size("grams") > 0, total / F.size("grams")).otherwise(F.lit(0.0))).drop("grams", "ratios")

    of = lambda verdict: F.when(F.col("ruled") == verdict, F.col("score"))
    spread = scored(df.select("ruled", "host", "path").filter(F.col("ruled").isNotNull() & of_threshold)).agg(
        F.avg(of("allow")).alias("ma"), F.stddev_pop(of("allow")).alias("sa"), F.avg(of("block")).alias("mb"), F.stddev_pop(of("block")).alias("sb")
    )
    middle = F.coalesce((F.col("ma") * F.col("sb") + F.col("mb") * F.col("sa")) / F.nullif(F.col("sa") + F.col("sb"), F.lit(0.0)), (F.col("ma") + F.col("mb")) / 2)
    df = scored(df).withColumn("threshold", spread.select(middle.alias("m")).scalar())
    by_model = F.when(F.col("score") < F.col("threshold"), F.lit("block")).otherwise(F.lit("allow"))
    return df.withColumn("verdict", F.coalesce("ruled", by_model)).drop("ruled")
