"""Personal data: base patterns as seeds, then bootstrapped contextual extraction, with DataFrame functions only.

Seeds are the matches of four patterns. The word, and the two words, that stand before one are candidate patterns of its
kind; a pattern and the places it precedes form a graph whose two sides score each other in every round. A place's score
is 1 if a seed of the kind starts there, the chance that one of its accepted patterns is right if they found an
identifier there, else 0; no pattern vouches for a place in its own score. A pattern's score is the mean score of all
places in the corpus that follow it, less those that identifiers of other kinds take: these are settled, so a pattern
may lead to several kinds. What it may find has the shape of its kind's seeds, so numbers may hold single spaces. Patterns that enough different identifiers support and whose score is high are accepted, what
follows them and looks like an identifier joins the known ones, and so on until a round accepts nothing new. In a text
where identifiers stand in no telling context nothing is added.

Every pattern with enough support is scored, over the whole corpus and by joins; the driver holds the accepted ones only.

Spans are code points, end exclusive. Defined cases: a null text is empty; repeated rows are handled each by itself; an
empty table gives an empty result; columns named base or spans are replaced.
"""

from __future__ import annotations

import itertools
import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.llm import common

KINDS = ("email", "ip", "card", "phone")
_L, _D = "[A-Za-z0-9._%+-]", "[A-Za-z0-9-]"
#: For each kind: a cheap test, what may stand before a match (it stops at the leftmost match), and the match.
#: All repeats that could run over the same characters twice are possessive, so time is linear in the text.
BASE = {
    "email": ("@", rf"(?:[^A-Za-z0-9._%+-]++|{_L}++(?!@{_D}++\.{_D}))*+", rf"{_L}++@{_D}++(?:\.{_D}++)++"),
    "ip": (r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]", r"(?:[^0-9]++|[0-9]++(?!\.[0-9]++\.[0-9]++\.[0-9]))*+", r"[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"),
    "card": (r"[0-9](?:[\x20-]?+[0-9]){15}", r"(?:[^0-9]++|(?![0-9](?:[\x20-]?[0-9]){15,18}+(?![\x20-]?[0-9]))[0-9](?:[\x20-]?[0-9])*+)*+", r"[0-9](?:[\x20-]?[0-9]){15,18}+"),
    "phone": (r"\+[0-9]", r"(?:[^+]++|\+(?![0-9][\x20().0-9-]+[0-9]))*+", r"\+[0-9][\x20().0-9-]+[0-9]"),
}
_DIGITS = "regexp_replace(m, '[^0-9]', '')"
_DIGIT = "cast(substring(d, length(d) - i + 1, 1) AS int)"
_LUHN = f"aggregate(sequence(1, length(d)), 0, (a, i) -> a + CASE WHEN i % 2 = 1 THEN {_DIGIT} WHEN {_DIGIT} > 4 THEN 2 * {_DIGIT} - 9 ELSE 2 * {_DIGIT} END) % 10 = 0"
#: What a match m must satisfy besides.
VALID = {
    "email": "true",
    "ip": "forall(split(m, '[.]'), p -> length(ltrim('0', p)) <= 3 AND coalesce(cast(nullif(ltrim('0', p), '') AS int), 0) <= 255)",
    "card": f"exists(array({_DIGITS}), d -> {_LUHN})",
    "phone": f"length({_DIGITS}) BETWEEN 8 AND 15",
}
_SPACE = r"\x20\x09-\x0D"
#: A token with a digit or an at sign, less the marks around it.
_TOKEN = rf"(?=[^{_SPACE}0-9@]*+[0-9@]){{first}}(?:[^{_SPACE}]*[A-Za-z0-9)])?"
#: 5 to 19 digits with brackets, dots, hyphens and single spaces between them; else a token.
_NUMBER = rf"(?:[+(]{{0,2}}[0-9](?:(?:[().-]|\x20(?!\x20)){{0,3}}[0-9]){{4,18}}(?![A-Za-z0-9])\)?|{_TOKEN.replace('{first}', f'(?=[^{_SPACE}]{{5}})[A-Za-z0-9+(]')})"
#: What may be found after a pattern of each kind: the shapes of the seeds, but looser. Fewer than 5 characters need an
#: at sign within, or a dot or colon.
FOUND = {
    "email": _TOKEN.replace("{first}", rf"(?=[^{_SPACE}]{{5}}|[^{_SPACE}]*?@[A-Za-z0-9])[A-Za-z0-9+(]"),
    "ip": _TOKEN.replace("{first}", rf"(?=[^{_SPACE}]{{5}}|[^{_SPACE}]*?[.:][A-Za-z0-9])[A-Za-z0-9+(:]"),
    "card": _NUMBER,
    "phone": _NUMBER,
}
#: Whether what was found, m, lacks the mark of its kind: such a span gives way to one of another kind at the same place.
LOOSE = {"email": "NOT contains(m, '@')", "ip": "m RLIKE '[^0-9A-Fa-f.:]' OR NOT m RLIKE '[.:]'", "card": "m RLIKE '[A-Za-z@]'", "phone": "m RLIKE '[A-Za-z@]'"}
#: None: as many rounds as accept something new.
ROUNDS = None
#: Up to so many last words of patterns, the places are narrowed to them before they are counted.
BROADCAST = 100_000
#: Different identifiers that a pattern needs, and the score from which it is accepted.
SUPPORT, CONFIDENT = 5, 0.8
SPAN = "struct<kind:int,start:bigint,end:bigint>"
_WORD = r"[^\x20\x09-\x0D]"


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _spans(gap: str, hit: str, text: str, number: int, valid: str) -> str:
    """SQL for the spans of all matches of `hit`, each after a `gap`. Both patterns hold no groups."""
    pattern = _quoted(rf"\G({gap})({hit})")
    sizes = f"zip_with(regexp_extract_all({text}, {pattern}, 1), regexp_extract_all({text}, {pattern}, 2), (g, m) -> named_struct('g', cast(length(g) AS bigint), 'm', m, 'n', cast(length(m) AS bigint)))"
    start = "aggregate(slice(z, 1, i), 0L, (a, y) -> a + y.g + y.n) + x.g"
    placed = f"flatten(transform(array({sizes}), z -> transform(z, (x, i) -> named_struct('m', x.m, 'start', {start}, 'n', x.n))))"
    valid = re.sub(r"\bm\b", "s.m", valid)
    return f"transform(filter({placed}, s -> {valid}), s -> named_struct('kind', {number}, 'start', s.start, 'end', s.start + s.n))"


def _let(name: str, value: str, body: str) -> str:
    """SQL that evaluates a value once, however often the body names it."""
    return f"transform(array({value}), {name} -> {body})[0]"


def base_spans(text: str = "text") -> Column:
    """All base spans of a text, by kind and start."""
    return F.expr(_base_sql(text))


def _base_sql(text: str = "text") -> str:
    each = [f"IF(`{text}` RLIKE {_quoted(test)}, {_spans(gap, hit, f'`{text}`', k, VALID[kind])}, cast(array() AS array<{SPAN}>))" for k, (kind, (test, gap, hit)) in enumerate(BASE.items())]
    return f"concat({', '.join(each)})"


def _spans_sql(accepted: dict[tuple[int, str], float]) -> str:
    """SQL for a struct of base and of all spans, each evaluated once."""
    if not accepted:
        return _let("b", _base_sql(), "named_struct('base', b, 'spans', b)")
    return _let("b", _base_sql(), f"named_struct('base', b, 'spans', array_sort(concat(b, {_added(accepted)})))")


def _contexts(rows: DataFrame) -> DataFrame:
    """kind, one and two (the word, and the two words, before a known span), the identifier, and whether it is a seed."""
    one = rows.select("text", F.explode_outer("known").alias("s")).filter("s IS NOT NULL").select(
        F.col("s.kind").alias("kind"), F.expr("substring(text, s.start + 1, s.end - s.start)").alias("what"), F.expr("substring(text, greatest(s.start - 80, 0) + 1, least(s.start, 80))").alias("before"), "s.start", "s.seed"
    )
    one = one.withColumn("words", F.expr(rf"filter(split(before, '[\\x20\\x09-\\x0D]+'), (w, i) -> w <> '' AND (i > 0 OR start <= 80))")).filter(r"before RLIKE '[\\x20\\x09-\\x0D]\\z' AND size(words) > 0")
    return one.select("kind", F.expr("element_at(words, -1)").alias("one"), F.expr("IF(size(words) > 1, concat(words[size(words) - 2], ' ', words[size(words) - 1]), NULL)").alias("two"), "what", "seed")


def _weighed(contexts: DataFrame, accepted: dict[tuple[int, str], float]) -> DataFrame:
    """kind, pattern, support, known (places of identifiers of the kind), settled (of all kinds) and weight, the sum of
    the known places' scores in millionths."""
    value = "IF(seed, 1000000L, {other})"
    if accepted:
        listed = ", ".join(f"struct({kind}, {_quoted(pattern)}, {round(1e6 * score)}L)" for (kind, pattern), score in accepted.items())
        scores = contexts.sparkSession.range(1).select(F.expr(f"inline(array({listed}))"))
        for name in ("one", "two"):
            contexts = contexts.join(F.broadcast(scores.toDF("kind", name, f"{name}_score")), ["kind", name], "left")
    else:
        contexts = contexts.selectExpr("*", "0L AS one_score", "0L AS two_score")
    # At most one other pattern stands before a place, so its score is the chance that one of the others is right.
    votes = ", ".join(f"named_struct('pattern', {own}, 'value', {value.format(other=f'coalesce({other}_score, 0L)')})" for own, other in (("one", "two"), ("two", "one")))
    each = contexts.select("kind", "what", F.expr(f"inline_outer(array({votes}))")).filter("pattern IS NOT NULL")
    found = each.groupBy("kind", "pattern").agg(F.countDistinct("what").alias("support"), F.count("*").alias("known"), F.sum("value").alias("weight"))
    return found.withColumn("settled", F.sum("known").over(Window.partitionBy("pattern")))


def _occurrences(docs: DataFrame, patterns: DataFrame) -> DataFrame:
    """pattern and places: how often each of the given patterns (distinct) stands before any word, over all documents."""
    places = "transform(IF(size(w) < 2, cast(array() AS array<int>), sequence(0, size(w) - 2)), i -> named_struct('a', IF(i > 0, w[i - 1], NULL), 'b', w[i]))"
    found = docs.select(F.expr("inline_outer(" + _let("w", r"filter(split(text, '[\\x20\\x09-\\x0D]+'), w -> w <> '')", places) + ")")).filter("b IS NOT NULL")
    lasts = patterns.select(F.substring_index("pattern", " ", -1).alias("b")).distinct()
    if lasts.count() <= BROADCAST:
        found = found.join(F.broadcast(lasts), "b", "left_semi")
    each = found.select(F.expr("explode_outer(array(b, concat(a, ' ', b)))").alias("pattern")).filter("pattern IS NOT NULL")
    return each.groupBy("pattern").agg(F.count("*").alias("places")).join(patterns, "pattern", "left_semi")


def _matches(patterns: dict[tuple[int, str], float], text: str) -> str:
    """SQL for the spans of what looks like an identifier of a kind after one of its accepted patterns."""
    out = []
    for kind in range(len(KINDS)):
        own = [p for k, p in patterns if k == kind]
        if own:
            before = "|".join(r"[\x20\x09-\x0D]++".join(map(re.escape, p.split(" "))) for p in sorted(own, key=len, reverse=True))
            gap = rf"[\s\S]*?(?<![^\x20\x09-\x0D])(?:{before})[\x20\x09-\x0D]++"
            out.append(f"IF({text} RLIKE {_quoted(before)}, {_spans(gap, FOUND[KINDS[kind]], text, kind, 'true')}, cast(array() AS array<{SPAN}>))")
    return f"concat({', '.join(out)})"


def bootstrap(docs: DataFrame, rounds: int | None = ROUNDS) -> dict[tuple[int, str], float]:
    """Scores of the accepted patterns by kind and pattern. docs: column text, without nulls."""
    accepted: dict[tuple[int, str], float] = {}
    for _ in itertools.count() if rounds is None else range(rounds):
        marked = _let("k", _spans_sql(accepted), "transform(k.spans, s -> named_struct('kind', s.kind, 'start', s.start, 'end', s.end, 'seed', array_contains(k.base, s)))")
        found = _weighed(_contexts(docs.select("text", F.expr(marked).alias("known"))), accepted)
        supported = common.cut(found.filter(F.col("support") >= SUPPORT), "patterns")
        places = _occurrences(docs, supported.select("pattern").distinct())
        score = F.expr("least(1D, weight / 1e6D / greatest(places - (settled - known), known))")
        scored = supported.join(places, "pattern").withColumn("score", score).filter(F.col("score") >= CONFIDENT)
        passed = {(r["kind"], r["pattern"]): r["score"] for r in scored.select("kind", "pattern", "score").collect()}
        if passed.keys() <= accepted.keys():
            break
        accepted |= passed
    return accepted


def _added(accepted: dict[tuple[int, str], float]) -> str:
    """SQL for what accepted patterns add to the base spans b: it overlaps none of them, nor an earlier addition; of two
    that start together the longer comes first, then one that isn't loose."""
    loose = "CASE s.kind " + " ".join(f"WHEN {k} THEN {re.sub(r'\bm\b', 'substring(text, cast(s.start + 1 AS int), cast(s.end - s.start AS int))', LOOSE[kind])}" for k, kind in enumerate(KINDS)) + " END"
    free = f"transform(filter({_matches(accepted, 'text')}, s -> NOT exists(b, y -> y.start < s.end AND s.start < y.end)), s -> struct(s.start AS start, -s.end AS back, {loose} AS loose, s.kind AS kind))"
    own = "named_struct('kind', s.kind, 'start', s.start, 'end', -s.back)"
    return f"flatten(transform(array(array_sort({free})), z -> transform(filter(z, (s, i) -> NOT exists(slice(z, 1, i), e -> -e.back > s.start)), s -> {own})))"


def find(df: DataFrame, text_col: str = "text", rounds: int | None = ROUNDS) -> DataFrame:
    """The rows with base and spans: arrays of (kind number, start, end), by kind and start."""
    kept = [c for c in df.columns if c not in ("base", "spans") or c == text_col]
    rows = df.select(F.struct(*kept).alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    accepted = bootstrap(rows.select("text"), rounds)
    found = rows.select("row", F.expr(_spans_sql(accepted)).alias("found"))
    return found.select(*(F.col("row")[c].alias(c) for c in kept), F.col("found.base").alias("base"), F.col("found.spans").alias("spans"))


def listed(spans: str) -> Column:
    """kind:start:end, joined by commas."""
    names = "array(" + ", ".join(f"'{k}'" for k in KINDS) + ")"
    return F.expr(f"array_join(transform(`{spans}`, s -> concat({names}[s.kind], ':', s.start, ':', s.end)), ',')")


def masked(text: str = "text", spans: str = "spans") -> Column:
    """The text with each span replaced by its kind in angle brackets."""
    names = "array(" + ", ".join(f"'<{k.upper()}>'" for k in KINDS) + ")"
    by_start = f"filter(array_sort(`{spans}`, (a, b) -> IF(a.start < b.start, -1, IF(a.start > b.start, 1, cast(b.end - a.end AS int)))), s -> true)"
    fold = (
        f"aggregate({by_start}, named_struct('at', 0L, 'parts', cast(array() AS array<string>)), (a, s) -> IF(s.start < a.at, a, named_struct('at', s.end,"
        f" 'parts', concat(a.parts, array(substring(`{text}`, cast(a.at + 1 AS int), cast(s.start - a.at AS int)), {names}[s.kind])))),"
        f" a -> concat(array_join(a.parts, ''), substring(`{text}`, cast(a.at + 1 AS int))))"
    )
    return F.expr(f"IF(size(`{spans}`) = 0, `{text}`, {fold})")
