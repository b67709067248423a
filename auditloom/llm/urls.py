"""URL filter: rules first, then the ratio of two character language models, in DataFrame functions only.

Accepted and rejected URLs (those that a rule decides) each train a variable-order Markov model over
characters: the probability of a character after its last three is that of the shorter context, updated by
the counts of the longer one, down to single characters. A URL's score is its log-likelihood under the
accepted model less that under the rejected one, divided by its length. A fifth of the decided URLs, by a hash,
trains nothing: the threshold lies where the scores of those, by class, are equally many standard deviations away.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from .common import cut

#: The rules, host and path.
RULES = (("allow", "com/"), ("block", "example.com/en/"), ("allow", "www.example.com/en/"), ("block", "net/es/"), ("block", "net/fr/"))
ORDER = 3
#: Weight of the shorter context, in characters seen.
PRIOR = 4.0
ALPHABET = 256
#: The table of log ratios is broadcast up to this many four-character strings (about 40 bytes each).
BROADCAST_ROWS = 400_000


def host_of(url: Column) -> Column:
    host = F.regexp_extract(url, r"(?s)\A.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(host, string.ascii_uppercase, string.ascii_lowercase), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)\A.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules: tuple[tuple[str, str], ...] = RULES) -> Column:
    """The longest rule that fits, else null."""
    fits = []
    for _, rule in sorted(rules, key=lambda r: (-len(r[1]), r[1])):
        name, _, rest = rule.partition("/")
        fits.append(F.when(((host == name) | host.endswith(f".{name}")) & path.startswith(f"/{rest}"), F.lit(rule)))
    return F.coalesce(*fits)


def apart(key: Column) -> Column:
    """Whether a decided URL is held out of training."""
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("long") % 5 == 0


def _grams(key: Column) -> Column:
    padded = F.concat(F.lit("^" * ORDER), key, F.lit("$"))
    return F.transform(F.sequence(F.lit(1), F.length(padded) - ORDER), lambda i: F.substring(padded, i, F.lit(ORDER + 1)))


def ratios(grams: DataFrame) -> DataFrame:
    """From grams(gram, allow, block) counts of four characters: rows (gram, ratio), natural log of the two probabilities' quotient."""
    level = None
    for n in range(1, ORDER + 2):
        mine = grams.groupBy(F.expr(f"substring(gram, {ORDER + 2 - n}, {n})").alias("g")).agg(F.sum("allow").alias("allow"), F.sum("block").alias("block"))
        mine = mine.withColumn("context", F.expr(f"substring(g, 1, {n - 1})"))
        totals = mine.groupBy("context").agg(F.sum("allow").alias("all_allow"), F.sum("block").alias("all_block"))
        mine = mine.join(totals, "context")
        if level is None:
            lower = F.lit(1.0 / ALPHABET)
            p, q = lower, lower
        else:
            mine = mine.withColumn("shorter", F.expr(f"substring(g, 2, {n - 1})")).join(level.select(F.col("g").alias("shorter"), F.col("p").alias("p0"), F.col("q").alias("q0")), "shorter")
            p, q = F.col("p0"), F.col("q0")
        level = mine.select("g", ((F.col("allow") + PRIOR * p) / (F.col("all_allow") + PRIOR)).alias("p"), ((F.col("block") + PRIOR * q) / (F.col("all_block") + PRIOR)).alias("q"))
    return level.select(F.col("g").alias("gram"), F.log(F.col("p") / F.col("q")).alias("ratio"))


def url_filter(pages: DataFrame, rules: tuple[tuple[str, str], ...] = RULES) -> DataFrame:
    """Rows (page_id, host, path, rule, verdict, score, threshold, held_out), one per row of ``pages``; page bodies are never read.

    Rules see host and path, the models the whole URL: scheme, query and fragment too. A URL without ``://``
    has an empty host and path, a null one is judged by the models as an empty string. Without URLs of both
    classes the models can't differ: all undecided URLs are allowed. Where no held-out URL of a class exists, the
    threshold comes from all decided ones. Repeated rows are judged alike. Each distinct URL is scored once.
    """
    split = pages.select("page_id", F.coalesce("url", F.lit("")).alias("key"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    named = split.withColumn("rule", rule_of(F.col("host"), F.col("path"), rules))
    verdicts = F.create_map(*[F.lit(x) for verdict, rule in rules for x in (rule, verdict)])
    keys = cut(named.groupBy("key").agg(F.count("*").alias("n"), F.first(verdicts[F.col("rule")], ignorenulls=True).alias("taught"), apart(F.col("key")).alias("apart")), "urls-keys")
    rows = keys.select("key", "n", "taught", "apart", F.explode(_grams(F.col("key"))).alias("gram"))
    counts = rows.groupBy("gram").agg(*[F.sum(F.when((F.col("taught") == v) & ~F.col("apart"), F.col("n")).otherwise(0)).alias(v) for v in ("allow", "block")])
    table = cut(ratios(cut(counts, "urls-counts")), "urls-ratios")
    small = table.count() <= BROADCAST_ROWS
    scored = cut(rows.join(F.broadcast(table) if small else table, "gram").groupBy("key", "taught", "apart", "n").agg(F.round(F.avg("ratio"), 9).alias("score")), "urls-scored")
    told = scored.where("taught is not null").groupBy("taught", "apart").agg(F.sum(F.col("score") * F.col("n")).alias("x"), F.sum(F.col("score") ** 2 * F.col("n")).alias("xx"), F.sum("n").alias("n")).collect()
    s = {r.taught: r for r in told if r.apart}
    if len(s) < 2:
        s = {v: Row(**{c: sum(r[c] for r in told if r.taught == v) for c in ("x", "xx", "n")}) for v in {r.taught for r in told}}
    threshold = float("-inf")
    if len(s) == 2:
        (ma, da), (mb, db) = (((r.x / r.n), max(1e-6, (r.xx / r.n - (r.x / r.n) ** 2)) ** 0.5) for r in (s["allow"], s["block"]))
        threshold = (ma * db + mb * da) / (da + db)
    judged = named.join(scored.select("key", "score", "apart"), "key", "left")
    verdict = F.coalesce(verdicts[F.col("rule")], F.when(F.col("score") >= F.lit(threshold), "allow").otherwise("block"))
    return judged.select("page_id", "host", "path", "rule", verdict.alias("verdict"), "score", F.lit(threshold).alias("threshold"), F.coalesce("apart", F.lit(False)).alias("held_out"))
