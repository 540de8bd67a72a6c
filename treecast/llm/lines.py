"""Repeated runs of lines, by winnowing, with DataFrame functions only.

Lines that hold a word are hashed. In every window of `run` neighbouring lines the least hash (the last of equal ones)
is the fingerprint, so any run of at least `run` lines that occurs twice yields the same fingerprint both times. First
the fingerprints are counted: those that stand once in the corpus end there, which is most of them. Around the places
of the others the match is extended both ways, over each window that chose the fingerprint; a window whose lines occur
earlier (in the order of id, text hash and position) is a later copy, and the later copies, joined where they overlap,
are the repeated runs that go. A line of at least `LONG` characters is a run by itself, with itself as its fingerprint, so a
passage that stands in one line is found between different neighbours too. Counts and first places are aggregated before anything is shuffled, and the
places of a fingerprint that a good part of the corpus shares are spread over many keys; pairs of places are never
formed.

Defined cases: a null text stays null and has no lines; lines without a word are never matched and stay; of repeated
rows with the same id and text all get the same result and are not copies of one another; an empty table gives an empty
result; columns named n_lines or n_removed are replaced.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treecast.llm import common

RUN = 2
#: Characters from which a line alone is a run.
LONG = 200
#: Fingerprints with more than one in HOT of the repeated places are hot; their places are dealt to SPREAD keys.
HOT, SPREAD = 1000, 64
#: SQL for the lines of a text, and for whether line x holds a word.
_LINES = "split(coalesce(text, ''), '\\n', -1)"
_HAS_WORD = "btrim(x, ' \\t\\r\\u000B\\u000C') <> ''"


def _let(name: str, value: str, body: str) -> str:
    """SQL that evaluates a value once, however often the body names it."""
    return f"transform(array({value}), {name} -> {body})[0]"


def _windows(docs: DataFrame, run: int) -> DataFrame:
    """k_id, k_text and windows: start, number of lines, place of the fingerprint, its hash, and 128 bits of the lines."""
    at = [f"z.h[s + {i}]" for i in range(run)]
    place = "s"
    for i in range(1, run):
        place = f"IF(z.h[s + {i}] <= z.h[{place}], s + {i}, {place})"
    window = f"named_struct('s', s, 'n', {run}, 'p', {place}, 'fp', {f'least({", ".join(at)})' if run > 1 else at[0]}, 'w1', xxhash64({', '.join(at)}), 'w2', xxhash64({', '.join(x.replace('z.h[', 'z.g[') for x in at)}))"
    hashed = "named_struct('h', transform(w, x -> xxhash64(x)), 'g', transform(w, x -> xxhash64('line', x)))"
    starts = f"IF(size(z.h) < {run}, cast(array() AS array<int>), sequence(0, size(z.h) - {run}))"
    several = f"transform({starts}, s -> {window})"
    if run > 1:
        # Marked as single in the second hash, so that it meets no window of several lines.
        one = "named_struct('s', s, 'n', 1, 'p', s, 'fp', z.h[s], 'w1', xxhash64(z.h[s]), 'w2', xxhash64(z.g[s], 'single'))"
        alone = f"transform(filter(IF(size(w) = 0, cast(array() AS array<int>), sequence(0, size(w) - 1)), s -> length(w[s]) >= {LONG}), s -> {one})"
        several = f"concat({several}, {alone})"
    windows = _let("w", f"filter({_LINES}, x -> {_HAS_WORD})", _let("z", hashed, several))
    return docs.select("k_id", "k_text", F.expr(windows).alias("windows"))


def later_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", run: int = RUN) -> DataFrame:
    """k_id, k_text and starts: the windows (s, n: first line and number of lines) that occur earlier in the corpus."""
    docs = df.select(*common.doc_key(id_col, text_col), F.col(text_col).alias("text"))
    rows = _windows(docs, run)
    # The outer forms of explode keep the optimiser from evaluating the windows a second time to test for emptiness.
    marks = rows.selectExpr("explode_outer(array_distinct(transform(windows, w -> struct(w.p, w.fp)))) AS m").select("m.fp").filter("fp IS NOT NULL").groupBy("fp").agg(F.count("*").alias("n")).filter("n > 1")
    marks = common.cut(marks, "line-marks")
    n = marks.agg(F.coalesce(F.sum("n"), F.lit(0))).head()[0]
    # Fewer than HOT fingerprints have more than one in HOT of all places; those places are spread over SPREAD keys.
    hot = F.broadcast(marks.filter(F.col("n") * HOT > n).select("fp", F.lit(SPREAD).alias("keys")))
    marks = marks.select("fp", F.explode(F.sequence(F.lit(0), F.when(F.col("n") * HOT > n, SPREAD - 1).otherwise(0))).alias("salt"))
    places = rows.selectExpr("k_id", "k_text", "inline_outer(windows)").filter("fp IS NOT NULL").join(hot, "fp", "left")
    # Marks grow with the corpus, so they are never broadcast: the plan is the same at every size.
    places = places.withColumn("salt", F.expr("cast(pmod(xxhash64(k_id, k_text, s), coalesce(keys, 1)) AS int)")).join(marks.hint("merge"), ["fp", "salt"], "left_semi").select("k_id", "k_text", "s", F.col("n").alias("size"), "w1", "w2")
    first = places.groupBy("w1", "w2").agg(F.min(F.struct("k_id", "k_text", "s")).alias("first"), F.count("*").alias("n")).filter("n > 1").drop("n")
    later = places.join(first, ["w1", "w2"]).filter("struct(k_id, k_text, s) <> first")
    return later.groupBy("k_id", "k_text").agg(F.collect_set(F.struct("s", "size")).alias("starts"))


def remove_runs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", run: int = RUN) -> DataFrame:
    """The rows with the text less its later repeated runs, n_lines (with a word) and n_removed."""
    kept = [c for c in df.columns if c not in ("n_lines", "n_removed") or c == text_col]
    others = [c for c in kept if c != text_col]
    keyed = df.select(F.struct(F.lit(0).alias("_none"), *others).alias("row"), *common.doc_key(id_col, text_col), F.col(text_col).alias("text"))
    joined = keyed.join(later_copies(df, id_col, text_col, run), ["k_id", "k_text"], "left")
    at = "filter(sequence(0, size(ls) - 1), i -> " + _HAS_WORD.replace("(x,", "(ls[i],") + ")"
    gone = "transform(array_distinct(flatten(transform(starts, x -> sequence(x.s, x.s + x.size - 1)))), p -> at[p])"
    text = "array_join(transform(array_except(sequence(0, size(ls) - 1), gone), i -> ls[i]), '\\n')"
    made = _let("ls", _LINES, _let("at", at, _let("gone", gone, f"named_struct('text', {text}, 'n_lines', size(at), 'n_removed', size(gone))")))
    same = f"named_struct('text', text, 'n_lines', size(filter({_LINES}, x -> {_HAS_WORD})), 'n_removed', 0)"
    done = joined.select("row", F.expr(f"IF(starts IS NULL, {same}, {made})").alias("made"))
    columns = [F.col("made.text").alias(c) if c == text_col else F.col("row")[c].alias(c) for c in kept]
    return done.select(*columns, F.col("made.n_lines").cast("long").alias("n_lines"), F.col("made.n_removed").cast("long").alias("n_removed"))
