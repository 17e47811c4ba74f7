"""URL filter: rules first, then a ratio of two character language models.

Rules are (verdict, prefix) pairs such as ("block", "com/en/"): the part before the
first slash is a host, which stands for itself and its subdomains, the rest a prefix
of the path. The longest fitting rule decides. URLs that no rule fits are judged by
the length-normalised difference of log-likelihood under two variable-order character
models, one of rejected and one of accepted URLs; both are counted from the URLs the
rules decide, or from any labelled table.

A model of order K predicts a character from up to K before it, by Witten-Bell
smoothing down to a uniform distribution. Only windows of K+1 characters are counted;
shorter ones are sums of these. What scoring needs is one signed number per seen window
and per seen context. These tables are whole and grow with the input, so they are joined
by shuffle: every different window of the pages is scored once, shortest first, so that
a join key has no more rows than there are characters. The scores go to the places of the
windows: the ``BROADCAST_ROWS`` most frequent windows by broadcast, any others by shuffle.
Numbers are scaled to integers: sums do not depend on the order of rows. Everything is
DataFrame functions; no Python runs on executors.

Cases: a null URL or one without "://" has empty host and path; repeated rows are judged
alike; where one of the two classes has no URL, every URL that no rule fits is allowed;
an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearpairs.llm.common import cut

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Log-likelihood differences are counted in this fraction of a nat.
SCALE = 1_000_000

#: So many windows at most are broadcast; a window beyond is one of rare ones.
BROADCAST_ROWS = 65_536

#: Stand before and after a URL in the models.
START, END = "\u0002", "\u0003"


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path of a URL; both empty where there is no ``://``."""
    at = F.locate("://", F.coalesce(url, F.lit("")))
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, "^[^/?#]*", 0), UPPER, LOWER)
    return host, F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def longest_rule(host: Column, path: Column, rules: Sequence[tuple[str, str]]) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, else null; block wins a tie."""
    fits = []
    for verdict, rule in sorted(rules, key=lambda r: (-len(r[1]), r[0] != "block", r[1])):
        if verdict not in ("allow", "block"):
            raise ValueError(f"no such verdict: {verdict}")
        site, slash, rest = rule.partition("/")
        inside = (host == site) | host.endswith("." + site)
        found = F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))
        fits.append(F.when(inside & path.startswith(slash + rest), found))
    nothing = F.lit(None).cast("struct<rule:string,verdict:string>")
    return F.coalesce(*fits, nothing)


def _windows(rows: DataFrame, order: int) -> DataFrame:
    """One row per character of ``line`` and of its end: gram, the character and ``order`` before it."""
    padded = F.concat(F.lit(START * order), F.col("line"), F.lit(END))
    at = F.explode(F.sequence(F.lit(1), F.length("line") + 1)).alias("_at")
    return rows.withColumn("_padded", padded).select("*", at).withColumn("gram", F.expr(f"substring(_padded, _at, {order + 1})")).drop("_padded", "_at")


def fit_ratio(labelled: DataFrame, order: int = 3, alphabet: int = 256) -> tuple[list[DataFrame], list[DataFrame]]:
    """Tables (gram, d) and (context, d) for each order, from rows (line, accepted).

    d is the scaled difference of log-probability, rejected less accepted: of a seen
    window, and of falling back from a seen context to the next shorter one.
    """
    grams = _windows(labelled, order).groupBy("gram").agg(
        F.sum(F.col("accepted").cast("long")).alias("a"), F.sum((~F.col("accepted")).cast("long")).alias("r")
    )
    counts = [grams]
    for _ in range(order):
        counts.insert(0, counts[0].groupBy(F.expr("substring(gram, 2)").alias("gram")).agg(F.sum("a").alias("a"), F.sum("r").alias("r")))
    seen, backs, lower = [], [], None
    for k, level in enumerate(counts):
        head = F.expr(f"substring(gram, 1, {k})")
        stats = level.groupBy(head.alias("context")).agg(
            F.sum("a").alias("na"), F.sum("r").alias("nr"),
            F.sum((F.col("a") > 0).cast("long")).alias("ta"), F.sum((F.col("r") > 0).cast("long")).alias("tr"),
        )
        joined = level.withColumn("context", head).join(stats, "context")
        if lower is None:
            joined = joined.withColumns({"la": F.lit(1.0 / alphabet), "lr": F.lit(1.0 / alphabet)})
        else:
            joined = joined.withColumn("short", F.expr("substring(gram, 2)")).join(lower, "short")

        def smoothed(n: str, total: str, kinds: str, below: str) -> Column:
            mixed = (F.col(n) + F.col(kinds) * F.col(below)) / (F.col(total) + F.col(kinds))
            return F.when(F.col(total) > 0, mixed).otherwise(F.col(below))

        level = cut(joined.select("gram", "a", "r", smoothed("a", "na", "ta", "la").alias("pa"), smoothed("r", "nr", "tr", "lr").alias("pr")))
        lower = level.select(F.col("gram").alias("short"), F.col("pa").alias("la"), F.col("pr").alias("lr"))
        scaled = lambda x: F.round(x * SCALE).cast("long")
        seen.append(level.select("gram", scaled(F.log("pr") - F.log("pa")).alias("d")))
        back = lambda t, n: F.when(F.col(n) > 0, F.log(F.col(t) / (F.col(n) + F.col(t)))).otherwise(F.lit(0.0))
        backs.append(stats.select("context", scaled(back("tr", "nr") - back("ta", "na")).alias("d")))
    return seen, backs


def score_lines(rows: DataFrame, model: tuple[list[DataFrame], list[DataFrame]], key: str) -> DataFrame:
    """Rows (key, score): the mean over characters of the log-likelihood difference in nats."""
    spread = _windows(rows.select(key, "line"), len(model[0]) - 1).select(key, "gram")
    values = score_windows(spread.groupBy("gram").agg(F.count("*").alias("n")), model)
    if values.count() <= BROADCAST_ROWS:
        scored = spread.join(F.broadcast(values.drop("n")), "gram")
    else:
        least = values.orderBy(F.desc("n")).limit(BROADCAST_ROWS).agg(F.min("n")).first()[0]
        often = values.where(F.col("n") > least).drop("n")
        near = spread.join(F.broadcast(often), "gram", "left")
        far = near.where("value is null").select(key, "gram").join(values.where(F.col("n") <= least).hint("merge"), "gram")
        scored = near.where("value is not null").select(key, "value").unionByName(far.select(key, "value"))
    return scored.groupBy(key).agg((F.sum("value") / F.count("*") / SCALE).alias("score"))


def score_windows(windows: DataFrame, model: tuple[list[DataFrame], list[DataFrame]]) -> DataFrame:
    """Rows (gram, n) of different windows with ``value``, the scaled difference of each."""
    seen, backs = model
    windows = cut(windows)
    levels = [windows]  # suffixes of the windows, by length
    for _ in seen[1:]:
        levels.insert(0, levels[0].select(F.expr("substring(gram, 2)").alias("gram")).distinct())
    value = None
    for k, level in enumerate(levels):
        found = level.join(seen[k], "gram", "left")
        if k:
            found = found.withColumn("context", F.expr(f"substring(gram, 1, {k})")).join(backs[k].withColumnRenamed("d", "back"), "context", "left")
            shorter = value.select(F.col("gram").alias("short"), F.col("value").alias("below"))
            found = found.withColumn("short", F.expr("substring(gram, 2)")).join(shorter, "short")
            best = F.coalesce("d", F.coalesce("back", F.lit(0)) + F.col("below"))
        else:
            best = F.coalesce("d", F.lit(0))
        value = found.select(*level.columns, best.cast("long").alias("value"))
    return cut(value)


def filter_urls(pages: DataFrame, rules: Sequence[tuple[str, str]], labelled: DataFrame | None = None, order: int = 3, key: str = "page_id", url: str = "url") -> DataFrame:
    """One row per page: key, host, path, rule, verdict and score (null where a rule decides).

    labelled: rows (line, accepted) to learn from; by default the host and path of the
    pages that a rule decides. The threshold lies between the mean scores of the two
    classes, nearer to the class whose scores spread less.
    """
    host, path = url_parts(F.col(url))
    parsed = pages.select(F.col(key).alias(key), host.alias("host"), path.alias("path"), F.monotonically_increasing_id().alias("_row"))
    parsed = parsed.withColumn("_rule", longest_rule(F.col("host"), F.col("path"), rules)).withColumn("line", F.concat("host", "path"))
    parsed = cut(parsed.select(key, "host", "path", "line", "_row", F.col("_rule.rule").alias("rule"), F.col("_rule.verdict").alias("_by_rule")))
    given = labelled if labelled is not None else parsed.where("_by_rule is not null").select("line", (F.col("_by_rule") == "allow").alias("accepted"))
    scores = cut(score_lines(parsed, fit_ratio(given, order), "_row"))
    found = parsed.join(scores, "_row", "left")
    known = found.where("_by_rule is not null").groupBy("_by_rule").agg(F.avg("score").alias("mean"), F.stddev_pop("score").alias("spread"))
    classes = {r["_by_rule"]: r for r in known.collect()}  # two rows at most
    if labelled is None and len(classes) < 2:
        by_model = F.lit("allow")
    else:
        by_model = F.when(F.col("score") > threshold(classes), F.lit("block")).otherwise(F.lit("allow"))
    return found.select(
        key, "host", "path", "rule", F.coalesce("_by_rule", by_model).alias("verdict"), F.when(F.col("_by_rule").isNull(), F.col("score")).alias("score")
    )


def threshold(classes: dict) -> float:
    """The calibrated cut between the mean scores of accepted and rejected URLs; 0 where one is unknown."""
    if len(classes) < 2:
        return 0.0
    low, high = classes["allow"], classes["block"]
    width = (low["spread"] or 0.0) + (high["spread"] or 0.0)
    share = (low["spread"] or 0.0) / width if width else 0.5
    return low["mean"] + (high["mean"] - low["mean"]) * share
