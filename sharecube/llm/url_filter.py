"""URL filter: host rules, then a ratio of two character language models.

Two smoothed variable-order Markov models are trained on the URLs that the rules accept and reject. The
probability of a character after a context of k characters is interpolated with that after k-1, down to a
uniform one. A URL's score is the log-likelihood difference along the longest context seen at each place,
divided by its length; it is compared with a threshold calibrated on the ruled URLs.

Everything is DataFrame expressions. The difference at order k is stored as the step from order k-1, so a
URL's score is one sum over the grams found, without a choice of the longest gram by place. Steps are whole
micro-units, so sums don't depend on order. The model has a row for every gram of the ruled URLs and grows with
them; it meets the grams of the URLs, counted by URL, in an ordinary join on the gram itself.

Edge cases: a null URL, or one without ``://``, has empty host and path, fits no rule and is scored on its
whole text (null: empty). An empty text, or no ruled URLs of one of the classes, gives ``allow``.
A score that equals the threshold is accepted. Repeated rows each get their row; URLs may be of any length; an empty
table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sharecube.llm.common import materialize

#: The rules of the contract, (verdict, host, path).
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
MICRO = 1_000_000
#: A text is cut into overlapping pieces of so many places, so that a long one is not copied for each of its places.
PIECE = 128


def url_parts(url: Column) -> tuple[Column, Column, Column]:
    """(text that is scored, host, path)."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url)))
    raw = F.coalesce(F.regexp_extract(rest, "^[^/?#]*", 0), F.lit(""))
    host = F.translate(raw, UPPER, LOWER)
    after = F.coalesce(F.substring(rest, F.length(raw) + 1, F.length(rest)), F.lit(""))
    return F.coalesce(rest, url, F.lit("")), host, F.regexp_extract(after, "^[^?#]*", 0)


def longest_rule(host: Column, path: Column, rules: Sequence[tuple[str, str, str]]) -> Column:
    """Struct (rule, verdict) of the longest rule that fits; equally long ones: the first by text; else null."""
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    cases = [
        F.when(((host == h) | host.endswith("." + h)) & path.startswith(p), F.struct(F.lit(h + p).alias("rule"), F.lit(v).alias("verdict")))
        for v, h, p in ordered
    ]
    return F.coalesce(*cases) if cases else F.lit(None).cast("struct<rule:string,verdict:string>")


def _weighted(labelled: DataFrame) -> DataFrame:
    """Distinct (s, accepted) and their number of rows."""
    return labelled.groupBy("s", "accepted").agg(F.count("*").alias("rows"))


def _grams(df: DataFrame, order: int, *keep: str) -> DataFrame:
    """A row for each place of ``s`` and each context length 0..order: gram (context and character), k."""
    padded = F.concat(F.lit("\u0002" * order), F.col("s"))
    starts = F.explode(F.sequence(F.lit(1), F.length("s"), F.lit(PIECE)))
    pieces = df.where(F.length("s") > 0).select(*keep, padded.alias("p"), starts.alias("start")).select(*keep, F.substring(F.col("p"), F.col("start"), F.lit(PIECE + order)).alias("p"))
    placed = pieces.select(*keep, "p", F.explode(F.sequence(F.lit(1), F.length("p") - order)).alias("i"))
    lengths = F.explode(F.array(*[F.lit(k) for k in range(order + 1)]))
    return placed.select(*keep, "p", "i", lengths.alias("k")).select(
        *keep, "k", F.substring(F.col("p"), F.col("i") + order - F.col("k"), F.col("k") + 1).alias("gram")
    )


def train(labelled: DataFrame, *, order: int = 3, strength: float = 4.0) -> DataFrame:
    """Model (gram, step) from all rows (s, accepted), each counted: step in micro-units; a gram's length tells its order."""
    counts = (
        _grams(_weighted(labelled), order, "accepted", "rows")
        .groupBy("k", "gram")
        .agg(F.sum(F.when(F.col("accepted"), F.col("rows")).otherwise(0)).alias("na"), F.sum(F.when(F.col("accepted"), 0).otherwise(F.col("rows"))).alias("nr"))
    )
    total = counts.withColumn("ctx", F.expr("substring(gram, 1, k)"))
    context = total.groupBy("k", "ctx").agg(F.sum("na").alias("ca"), F.sum("nr").alias("cr"))
    both = materialize(total.join(context, ["k", "ctx"]), "grams")
    level, levels = None, []
    for k in range(order + 1):
        here = both.where(F.col("k") == k)
        if level is None:
            lower = here.withColumns({"la": F.lit(1 / 256), "lr": F.lit(1 / 256), "below": F.lit(0.0)})
        else:
            lower = here.withColumn("short", F.expr("substring(gram, 2)")).join(
                level.select(F.col("gram").alias("short"), F.col("pa").alias("la"), F.col("pr").alias("lr"), F.col("ratio").alias("below")), "short"
            )
        level = lower.select(
            "gram",
            ((F.col("na") + strength * F.col("la")) / (F.col("ca") + strength)).alias("pa"),
            ((F.col("nr") + strength * F.col("lr")) / (F.col("cr") + strength)).alias("pr"),
            "below",
        ).select("gram", "pa", "pr", "below", F.log(F.col("pa") / F.col("pr")).alias("ratio"))
        levels.append(level.select("gram", F.round((F.col("ratio") - F.col("below")) * MICRO).cast("long").alias("step")))
    return reduce(DataFrame.unionAll, levels)


def score(texts: DataFrame, model: DataFrame, *, order: int = 3) -> DataFrame:
    """(s, score) for each distinct ``s``: mean micro-units a character; ``s`` without a known gram is left out."""
    named = materialize(texts.select("s").distinct().withColumn("u", F.monotonically_increasing_id()), "texts")
    found = _grams(named, order, "u").groupBy("u", "gram").agg(F.count("*").alias("times")).join(model, "gram")
    total = found.groupBy("u").agg(F.sum(F.col("times") * F.col("step")).alias("total"))
    return named.join(total, "u").select("s", (F.col("total") / F.length("s")).alias("score"))


def filter_urls(
    pages: DataFrame,
    *,
    id_col: str = "page_id",
    url_col: str = "url",
    rules: Sequence[tuple[str, str, str]] = RULES,
    order: int = 3,
    strength: float = 4.0,
) -> DataFrame:
    """(page_id, host, path, rule, verdict, score): the rule's verdict, else that of the model ratio."""
    text, host, path = url_parts(F.col("url"))
    base = (
        pages.select(F.col(f"`{id_col}`").alias("page_id"), F.col(f"`{url_col}`").alias("url"))
        .select("page_id", text.alias("s"), host.alias("host"), path.alias("path"))
        .withColumn("r", longest_rule(F.col("host"), F.col("path"), rules))
        .select("page_id", "s", "host", "path", "r.rule", "r.verdict")
    )
    texts = base.select("s", (F.col("verdict") == "allow").alias("accepted"))
    labelled = texts.where(F.col("accepted").isNotNull())
    model = materialize(train(labelled, order=order, strength=strength), "model")
    scored = materialize(score(texts, model, order=order), "scored")
    ruled = _weighted(labelled).join(scored, "s")
    means = ruled.groupBy("accepted").agg((F.sum(F.col("rows") * F.col("score")) / F.sum("rows")).alias("mean"))
    spreads = (
        ruled.join(F.broadcast(means), "accepted")
        .groupBy("accepted", "mean")
        .agg(F.sqrt(F.sum(F.col("rows") * (F.col("score") - F.col("mean")) ** 2) / F.sum("rows")).alias("sd"))
    )
    by_class = spreads.agg(
        *[
            F.coalesce(F.max(F.when(c, F.col(x))), F.lit(0.0)).alias(n)
            for n, x, c in (("ma", "mean", F.col("accepted")), ("sa", "sd", F.col("accepted")), ("mr", "mean", ~F.col("accepted")), ("sr", "sd", ~F.col("accepted")))
        ],
        (F.count("*") == 2).alias("both"),
    )
    spread = F.col("sa") + F.col("sr")
    middle = F.when(spread > 0, (F.col("ma") * F.col("sr") + F.col("mr") * F.col("sa")) / spread).otherwise((F.col("ma") + F.col("mr")) / 2)
    limit = by_class.select(F.when(F.col("both"), middle).alias("threshold"))
    judged = base.join(scored, "s", "left").crossJoin(F.broadcast(limit))
    by_model = F.when(F.col("score") < F.col("threshold"), "block").otherwise("allow")
    return judged.select("page_id", "host", "path", "rule", F.coalesce("verdict", by_model).alias("verdict"), (F.col("score") / MICRO).alias("score"))
