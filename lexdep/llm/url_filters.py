"""URL filters, native: host and path rules, then a ratio of two variable-order Markov models over characters.

Characters are folded to 32 classes. For an order k the chance of a character after a context of k characters is
interpolated with that after the shorter context, (count + S * lower) / (context count + S), so contexts that
training has not seen back off by themselves. The log chance of a URL is a sum of one term for each of its
substrings of up to ORDER + 1 characters; both models thus become one table from substring to log difference, and
scoring is one join of substrings with it and one sum a page. The table has at most 33**1 + .. + 33**(ORDER + 1)
rows, the bound of its broadcast. The models learn from the URLs that the rules decide; the cut lies where both
classes' length-normalised scores are equally many standard deviations away.

Cases: a null URL, or one without ://, has empty host and path, and no rule fits it; a URL without characters scores
0; repeated rows are judged alike (rows are told apart by url, so page_id may repeat or be null); if one class has no URL
the models are not fitted and the verdict is allow; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexdep.functions.durable import cut

#: Longest context in characters.
ORDER = 3
#: Characters of a slice of a URL.
SLICE = 256
#: Strength of the shorter context.
STRENGTH = 4.0
#: Fixed: the 32 classes; digits are one, any character outside is '_'.
CLASSES = "abcdefghijklmnopqrstuvwxyz0/.-?_"
#: Ends every folded URL and stands nowhere else, so that no substring with it is a context.
END = "$"


@dataclass(frozen=True)
class UrlRule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path


RULES = (
    UrlRule("block", "com", "/en/"), UrlRule("allow", "example.com", "/en/7"), UrlRule("allow", "net", "/de/"),
    UrlRule("block", "example.net", "/de/8"), UrlRule("block", "org", "/es/"),
)


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; empty for null or no ://."""
    host = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    """What follows the host up to ?, # or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_fit(host: Column, path: Column, rules: Sequence[UrlRule]) -> tuple[Column, Column]:
    """Name and verdict of the longest rule that fits; null without one."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: len(r.name)):
        fits = ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)
        name, verdict = F.when(fits, F.lit(rule.name)).otherwise(name), F.when(fits, F.lit(rule.verdict)).otherwise(verdict)
    return name, verdict


def folded(url: Column) -> Column:
    """The URL in the model's classes, with an end mark."""
    return F.concat(F.regexp_replace(F.regexp_replace(F.lower(F.coalesce(url, F.lit(""))), "[0-9]", "0"), r"[^a-z0/.\-?]", "_"), F.lit(END))


def substrings(rows: DataFrame, text: str, order: int) -> DataFrame:
    """A row for each substring of 1 to order + 1 characters, as column gram; the text itself is not carried along.

    A text is cut into slices of SLICE characters, each with the order characters behind it, in one pass; substrings are
    cut from the slices, so the work is linear in the text's length.
    """
    slices = F.regexp_extract_all(F.col(text), F.lit(f"(?s)(?=(.{{1,{SLICE + order}}})).{{1,{SLICE}}}"), F.lit(1))
    sliced = rows.withColumn("_slice", F.explode(slices)).drop(text)
    at = sliced.withColumn("_at", F.explode(F.sequence(F.lit(1), F.least(F.lit(SLICE), F.length("_slice")))))
    room = F.least(F.lit(order + 1), F.length("_slice") - F.col("_at") + 1)
    return at.withColumn("_len", F.explode(F.sequence(F.lit(1), room))).withColumn("gram", F.expr("substring(_slice, _at, _len)")).drop("_slice", "_at", "_len")


def ratio_table(training: DataFrame, order: int = ORDER, strength: float = STRENGTH) -> DataFrame:
    """gram and value, the sum over a URL's substrings of which is log p_allow - log p_block.

    training: folded URLs as column text, and boolean good. A substring's value is its own step from the shorter
    context, less the step that its absence would have meant, plus the step that its being a context means.
    """
    counts = cut(substrings(training, "text", order).groupBy("gram").agg(F.count_if("good").alias("n1"), F.count_if(~F.col("good")).alias("n0")))
    size = len(CLASSES) + 1
    totals = counts.where(F.length("gram") == 1).agg(F.sum("n1").alias("t1"), F.sum("n0").alias("t0")).first()
    as_context = counts.where(F.length("gram") > 1).groupBy(F.expr("substring(gram, 1, length(gram) - 1)").alias("gram")).agg(F.sum("n1").alias("c1"), F.sum("n0").alias("c0"))
    known = cut(counts.join(as_context, "gram", "left").na.fill(0, ["c1", "c0"]))

    level = known.where(F.length("gram") == 1)
    for c in "10":
        level = level.withColumn(f"p{c}", (F.col(f"n{c}") + strength / size) / (float(totals[f"t{c}"] or 0) + strength))
    # A single character has no shorter context: its step is its whole log chance.
    level = level.withColumn("step", F.log("p1") - F.log("p0"))
    table = level
    for k in range(2, order + 2):
        grams = known.where(F.length("gram") == k)
        lower = level.select(F.col("gram").alias("_suffix"), F.col("p1").alias("q1"), F.col("p0").alias("q0"))
        context = table.where(F.length("gram") == k - 1).select(F.col("gram").alias("_context"), F.col("c1").alias("x1"), F.col("c0").alias("x0"))
        level = grams.withColumn("_suffix", F.expr("substring(gram, 2)")).join(lower, "_suffix").withColumn("_context", F.expr(f"substring(gram, 1, {k - 1})")).join(context, "_context")
        for c in "10":
            level = level.withColumn(f"p{c}", (F.col(f"n{c}") + strength * F.col(f"q{c}")) / (F.col(f"x{c}") + strength))
        seen = F.log(F.col("p1") / F.col("q1")) - F.log(F.col("p0") / F.col("q0"))
        unseen = F.log(strength / (F.col("x1") + strength)) - F.log(strength / (F.col("x0") + strength))
        level = cut(level.withColumn("step", seen - unseen).select(*table.columns))  # each level stands on the one below twice
        table = table.unionByName(level)
    back_off = F.when((F.col("c1") > 0) | (F.col("c0") > 0), F.log(strength / (F.col("c1") + strength)) - F.log(strength / (F.col("c0") + strength))).otherwise(0.0)
    return cut(table.select("gram", (F.col("step") + back_off).alias("value")))


def ratio_scores(urls: DataFrame, table: DataFrame, order: int = ORDER) -> DataFrame:
    """key and score: the log ratio a character, of each row of urls (columns key, text; key tells the rows apart)."""
    # an inner join would have Spark test every substring by the conditions that made the table
    hits = substrings(urls.select("key", "text"), "text", order).join(F.broadcast(table), "gram", "left")
    # every character begins one substring of length 1
    return hits.groupBy("key").agg(F.coalesce(F.sum(F.round("value", 9).cast("decimal(28,9)")).cast("double"), F.lit(0.0)).alias("total"), F.count_if(F.length("gram") == 1).alias("n")).select("key", (F.col("total") / F.col("n")).alias("score"))


def filter_urls(pages: DataFrame, rules: Sequence[UrlRule] = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict and score of every row of pages."""
    rows = pages.select("page_id", "url")
    rule, decided = rule_fit(F.col("host"), F.col("path"), rules)
    judged = rows.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url"))).withColumn("rule", rule).withColumn("decided", decided)
    training = judged.where("decided is not null").select(folded(F.col("url")).alias("text"), (F.col("decided") == "allow").alias("good"))
    balance = training.agg(F.count_if("good").alias("good"), F.count_if(~F.col("good")).alias("bad")).first()
    if not balance["good"] or not balance["bad"]:
        return judged.select("page_id", "host", "path", "rule", F.coalesce("decided", F.lit("allow")).alias("verdict"), F.lit(0.0).alias("score"))
    known = judged.where("url is not null")
    distinct = known.groupBy("url").agg(F.first("decided").alias("decided"))
    # URLs are few bytes and much work: deal them out anew, lest small partitions be joined into one; a number stands for each
    distinct = cut(distinct.repartition(int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")), "url").withColumn("key", F.monotonically_increasing_id()))
    scores = cut(ratio_scores(distinct.select("key", folded(F.col("url")).alias("text")), ratio_table(training)))
    found = distinct.join(scores, "key").select(F.col("url").alias("_url"), F.col("decided").alias("_decided"), "score")
    scored = known.join(found, F.col("url") == F.col("_url")).drop("_url", "_decided").unionByName(judged.where("url is null").withColumn("score", F.lit(0.0)))
    spread = {r["decided"]: r for r in found.withColumnRenamed("_decided", "decided").where("decided is not null").groupBy("decided").agg(F.avg("score").alias("mean"), F.coalesce(F.stddev_pop("score"), F.lit(0.0)).alias("sd")).collect()}
    good, bad = spread["allow"], spread["block"]
    width = good["sd"] + bad["sd"]
    bound = (good["mean"] * bad["sd"] + bad["mean"] * good["sd"]) / width if width else (good["mean"] + bad["mean"]) / 2
    by_model = F.when(F.col("score") >= F.lit(bound), "allow").otherwise("block")
    return scored.select("page_id", "host", "path", "rule", F.coalesce("decided", by_model).alias("verdict"), "score")
