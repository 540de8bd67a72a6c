"""URL filter: rules first, then the ratio of two character models of varying order, with DataFrame functions only.

URLs that a rule fits are the accepted and rejected examples; each kind has a model of its own, counted over all of
them. A model is a tree of contexts, the up to `DEPTH` characters before a character. It grows level by level: a context
refines its shorter one by Witten-Bell smoothing (its counts, and the shorter context's chance weighed by the number of
different characters seen after it), and it is pruned, so that the shorter one's chance stands, unless the examples
become likelier by more than the description of the context costs: half the log of its count for each character seen
after it. How deep the tree is thus differs from place to place, and it grows with the examples.

A URL's score is the mean log ratio of the two models per character, in whole millionths, so sums don't depend on their
order. The threshold is calibrated on a fold that is kept out of the counts: of all scores in steps of a thousandth the
one at which the shares of accepted examples below and of rejected ones not below add up to least (the least of equal
ones), counted over the whole fold.

The models are joined, not sent to everybody: only the entries of n-grams that make up more than one in `HOT` of all
places, so fewer than `HOT` of them at any size of the input, are broadcast, which keeps them out of the shuffle too.

Defined cases: a null URL, or one without "://", has an empty host and path and is judged by the models; without
examples of both kinds in both folds the threshold is 0, and without any every score is 0 and the verdict is allow;
repeated rows are judged alike and all returned; other columns don't take part and are not returned; an empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.llm import common

#: (verdict, host, path). A rule fits its host and all subdomains where the path starts with the rule's.
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: Characters of the longest context, and the chance of a character in no context at all.
DEPTH, UNIFORM = 5, 1 / 256
#: One in so many of all places: n-grams above that share are joined by broadcast.
HOT = 1000
#: First characters of a URL's md5 that put it into the fold for the threshold.
FOLD = ("0", "1", "2", "3")
KINDS = ("accepted", "rejected")


def host_path(url: str = "url") -> tuple[Column, Column]:
    rest = F.expr(f"IF(instr(`{url}`, '://') > 0, substring(`{url}`, instr(`{url}`, '://') + 3), '')")
    rest = F.coalesce(rest, F.lit(""))
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    return F.translate(F.regexp_extract(rest, "^[^/?#]*", 0), upper, lower), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def rule_of(rules: tuple[tuple[str, str, str], ...] = RULES) -> tuple[Column, Column]:
    """The longest rule that fits columns host and path, and its verdict; null where none does."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, host, path in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        name, verdict = F.when(fits, F.lit(host + path)).otherwise(name), F.when(fits, F.lit(kind)).otherwise(verdict)
    return name, verdict


def _grams(pages: DataFrame) -> DataFrame:
    """Every character with the `DEPTH` before it; digits are one character, and the text's start and end are marked."""
    text = f"concat('{'^' * DEPTH}', regexp_replace(concat(host, path), '[0-9]', '0'), '$')"
    grams = F.expr(f"explode(transform(array({text}), t -> transform(sequence(1, length(t) - {DEPTH}), i -> substring(t, i, {DEPTH + 1})))[0])")
    return pages.select("uid", "ruled", "held_out", grams.alias("gram"))


def log_ratios(counts: DataFrame) -> DataFrame:
    """gram, places and ratio of every n-gram (columns gram, places, accepted, rejected: once for each n-gram)."""
    levels = [counts.withColumn("back", F.col("gram"))]
    for size in range(DEPTH, 0, -1):
        levels.append(levels[-1].groupBy(F.expr(f"right(back, {size})").alias("back")).agg(*(F.sum(k).alias(k) for k in KINDS)))
    table = None
    for size, level in enumerate(reversed(levels), 1):
        # What stands before the last character: the context that this level adds.
        level = level.withColumn("context", F.expr(f"left(back, {size - 1})"))
        if table is None:
            level = level.withColumns({f"p_{k}": F.lit(UNIFORM) for k in KINDS})
        else:
            level = level.join(table, F.expr(f"right(back, {size - 1})") == F.col("shorter")).drop("shorter")
        by = Window.partitionBy("context")
        for k in KINDS:
            n, t = F.sum(k).over(by), F.sum(F.expr(f"cast({k} > 0 AS bigint)")).over(by)
            gain = F.sum(F.expr(f"IF({k} > 0, {k} * ln({k} / (n_{k} * p_{k})), 0.0)")).over(by)
            level = level.withColumns({f"n_{k}": n, f"t_{k}": t}).withColumn(f"gain_{k}", gain)
        # The empty context is always kept: the tree has a root.
        kept = lambda k: f"n_{k} > 0 AND ({size == 1} OR gain_{k} > 0.5 * t_{k} * ln(n_{k}))"
        level = level.withColumns({f"p_{k}": F.expr(f"IF({kept(k)}, ({k} + t_{k} * p_{k}) / (n_{k} + t_{k}), p_{k})") for k in KINDS})
        table = level.select(F.col("back").alias("shorter"), *(f"p_{k}" for k in KINDS)) if size <= DEPTH else level
    return table.select("gram", "places", F.expr("cast(round(1e6 * (ln(p_accepted) - ln(p_rejected))) AS bigint)").alias("ratio"))


def threshold(scored: DataFrame) -> float:
    """The step of scores (columns ruled, held_out, score) with the least sum of both kinds' shares of wrong verdicts."""
    count = lambda kind: F.sum(F.expr(f"cast(ruled = '{kind}' AS bigint)")).alias(kind)
    # A row for each thousandth: scores are bounded by the logs of counts, so these are few at any size of the input.
    steps = scored.filter("held_out AND ruled IS NOT NULL").groupBy(F.expr("cast(floor(score / 1000) AS bigint)").alias("step")).agg(count("allow"), count("block"))
    before = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    sums = {"lost": F.coalesce(F.sum("allow").over(before), F.lit(0)), "stopped": F.coalesce(F.sum("block").over(before), F.lit(0)), "a": F.sum("allow").over(every), "b": F.sum("block").over(every)}
    wrong = F.expr("cast(lost AS decimal(19, 0)) * cast(b AS decimal(19, 0)) + cast(b - stopped AS decimal(19, 0)) * cast(a AS decimal(19, 0))")
    least = steps.withColumns(sums).filter("a > 0 AND b > 0").orderBy(wrong, "step").select("step").head()
    return 0.0 if least is None else 1000.0 * least["step"]


def judge(df: DataFrame, id_col: str = "page_id", url_col: str = "url", rules: tuple[tuple[str, str, str], ...] = RULES) -> DataFrame:
    """id, host, path, rule, verdict, score (mean log ratio per character in millionths) of every row."""
    host, path = host_path(url_col)
    name, verdict = rule_of(rules)
    pages = df.withColumns({"host": host, "path": path}).select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), "host", "path")
    pages = pages.withColumns({"rule": name, "ruled": verdict, "held_out": F.substring(F.md5(F.coalesce("url", F.lit(""))), 1, 1).isin(*FOLD)})
    # Kept, since rows are numbered: an n-gram then carries its row's number instead of the whole URL.
    pages = common.cut(pages.withColumn("uid", F.monotonically_increasing_id()), "urls")
    grams = _grams(pages)
    example = lambda kind: F.sum(F.expr(f"cast(coalesce(NOT held_out AND ruled = '{kind}', false) AS bigint)"))
    counts = common.cut(grams.groupBy("gram").agg(F.count("*").alias("places"), example("allow").alias("accepted"), example("block").alias("rejected")), "urls-counts")
    model = common.cut(log_ratios(counts), "urls-model")
    n = model.agg(F.coalesce(F.sum("places"), F.lit(0))).head()[0]
    hot = F.broadcast(model.filter(F.col("places") * HOT > n).select("gram", F.col("ratio").alias("often")))
    rest = model.filter(F.col("places") * HOT <= n).select("gram", "ratio")
    # Sums of what the broadcast entries give travel as one row for each URL; the others are joined.
    known = grams.select("uid", "gram").join(hot, "gram", "left")
    parts = known.filter("often IS NOT NULL").select("uid", F.col("often").alias("ratio")).unionByName(known.filter("often IS NULL").join(rest, "gram").select("uid", "ratio"))
    summed = parts.groupBy("uid").agg(F.sum("ratio").alias("total"), F.count("*").alias("n"))
    scored = common.cut(pages.join(summed, "uid").withColumn("score", F.expr("cast(floor(total / n) AS bigint)")), "urls-scored")
    verdict = F.coalesce("ruled", F.when(F.col("score") >= threshold(scored), "allow").otherwise("block"))
    return scored.select(F.col("id").alias(id_col), "host", "path", "rule", verdict.alias("verdict"), "score")
