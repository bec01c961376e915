"""URL filters: host and path rules, then a ratio of two character language models. DataFrame functions only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Symbols a model tells apart: 26 letters, one digit, ten marks, the two ends and one for all others.
SYMBOLS = 40


def host_and_path(url) -> tuple[F.Column, F.Column]:
    """Host in lower case and path of a url column; both empty without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    rest = F.coalesce(rest, F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def matching_rule(host, path, rules: Sequence[tuple[str, str]]) -> tuple[F.Column, F.Column]:
    """The longest rule that fits, and its verdict; null, if none does. Rules are ``host/path`` with a verdict."""
    rule = verdict = F.lit(None).cast("string")
    for text, says in sorted(rules, key=lambda r: len(r[0])):  # a longer rule wraps the shorter ones
        name, _, rest = text.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith("/" + rest)
        rule, verdict = F.when(fits, text).otherwise(rule), F.when(fits, says).otherwise(verdict)
    return rule, verdict


def symbols(url, order: int) -> F.Column:
    """Characters of a url as the models see them, in an array: starts, lower case with digits as 0 and rare ones as ~, an end."""
    text = F.regexp_replace(F.regexp_replace(F.lower(F.coalesce(url, F.lit(""))), "[0-9]", "0"), r"[^a-z0.:/?=&#_-]", "~")
    body = F.filter(F.split(text, ""), lambda c: c != "")
    return F.concat(F.array(*[F.lit("^")] * order), body, F.array(F.lit("$")))


def windows(chars: str, order: int) -> F.Column:
    """Each character with the ``order`` characters before it."""
    return F.expr(f"transform(sequence({order + 1}, size({chars})), i -> concat({', '.join(f'{chars}[i - {k}]' for k in range(order + 1, 0, -1))}))")


def gram_scores(labelled: DataFrame, seen: DataFrame, order: int) -> DataFrame:
    """(gram, score) for every window in ``seen``: log chance under the accepted over that under the rejected model.

    ``labelled`` has windows with counts ``yes`` and ``no``. A chance of order k mixes the counts of its context with the
    chance of order k - 1, with a weight by the number of different characters after the context; a context that a
    class has not seen leaves its lower order as it is. All tables have at most SYMBOLS ** (order + 1) rows.
    """
    base = labelled.select("yes", "no", F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.substring("gram", order + 1 - k, k + 1).alias("g")) for k in range(order + 1)])).alias("x"))
    grams = stored(base.groupBy("x.k", "x.g").agg(F.sum("yes").alias("yes"), F.sum("no").alias("no")).withColumn("ctx", F.expr("substring(g, 1, k)")))
    total = lambda c: F.sum(c)
    kinds = lambda c: F.sum(F.when(F.col(c) > 0, 1).otherwise(0))
    contexts = stored(grams.groupBy("k", "ctx").agg(total("yes").alias("ny"), kinds("yes").alias("ty"), total("no").alias("nn"), kinds("no").alias("tn")))
    out = seen.select("gram", F.lit(1.0 / SYMBOLS).alias("py"), F.lit(1.0 / SYMBOLS).alias("pn"))
    for k in range(order + 1):
        part = out.withColumn("g", F.substring("gram", order + 1 - k, k + 1)).withColumn("ctx", F.expr(f"substring(g, 1, {k})"))
        c = contexts.filter(F.col("k") == k).drop("k")
        n = grams.filter(F.col("k") == k).select("g", "yes", "no")
        part = part.join(c, "ctx", "left").join(n, "g", "left").fillna(0, ["yes", "no", "ny", "ty", "nn", "tn"])
        mixed = lambda p, count, rows, kind: F.when(F.col(rows) > 0, (F.col(count) + F.col(kind) * F.col(p)) / (F.col(rows) + F.col(kind))).otherwise(F.col(p))
        out = part.select("gram", mixed("py", "yes", "ny", "ty").alias("py"), mixed("pn", "no", "nn", "tn").alias("pn"))
    return out.select("gram", F.log(F.col("py") / F.col("pn")).alias("score"))


def judge_urls(pages: DataFrame, rules: Sequence[tuple[str, str]], order: int = 3, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(page_id, host, path, rule, verdict, score) for every row.

    Urls that a rule decides train two models of what follows up to ``order`` characters, one of allowed and one of
    blocked urls. A url without a rule has the mean, over its characters, of the log ratio of the two; it is allowed at
    or over a limit halfway between the point over which 95% of the allowed and that under which 95% of the blocked
    urls score, taken on the quarter of the ruled urls that the models have not seen. Without urls of both kinds the
    limit is zero. Null and empty urls are scored by their end alone, urls of any length as a whole; repeated rows each
    give a row; null ids stay; other columns are not read, whatever their names; an empty table gives an empty result.
    """
    host, path = host_and_path(F.col(url_col))
    rows = pages.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), host.alias("host"), path.alias("path"))
    rule, says = matching_rule(F.col("host"), F.col("path"), rules)
    rows = rows.select("page_id", "url", "host", "path", rule.alias("rule"), says.alias("says"))
    test = F.substring(F.md5(F.coalesce("url", F.lit(""))), 1, 1).isin("0", "4", "8", "c")
    rows = stored(rows.select(F.monotonically_increasing_id().alias("row"), "*", test.alias("test"), symbols(F.col("url"), order).alias("chars")))
    each = rows.select("row", "says", "test", F.explode(windows("chars", order)).alias("gram"))
    learn = F.when(~F.col("test"), F.col("says"))
    seen = stored(each.groupBy("gram").agg(F.sum(F.when(learn == "allow", 1).otherwise(0)).alias("yes"), F.sum(F.when(learn == "block", 1).otherwise(0)).alias("no")))
    table = stored(gram_scores(seen.filter("yes + no > 0"), seen.select("gram"), order))
    known = F.broadcast(table) if table.count() <= 300_000 else table  # a larger alphabet or order: a plain join
    scored = each.join(known, "gram").groupBy("row").agg(F.avg("score").alias("score"))
    scored = stored(rows.drop("chars", "url").join(scored, "row"))
    held = scored.filter("test and says is not null").groupBy("says")
    at = {r["says"]: r for r in held.agg(F.percentile_approx("score", 0.05, 100_000).alias("low"), F.percentile_approx("score", 0.95, 100_000).alias("high")).collect()}
    limit = (at["allow"]["low"] + at["block"]["high"]) / 2 if len(at) == 2 else 0.0
    verdict = F.coalesce("says", F.when(F.col("score") >= limit, "allow").otherwise("block"))
    return scored.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "score")
