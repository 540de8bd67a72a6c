"""Quality rules as a ledger of bits.

Every rule is evaluated once for every document. The ledger keeps the measurements and one integer whose bit i says
that rule i failed; policies are versioned masks over those bits, so that a new policy, or the effect of leaving a rule
out of one, needs no second look at the texts.

Defined cases: a null text has no words, lines or symbols (and so fails `too_few_words`); repeated rows are judged each
by itself; columns whose names clash with the ledger's are replaced by the ledger's.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_distinct", "n_upper", "n_lower")
WINDOW = 8
#: Name -> condition on the measures under which a document fails. The position in this table is the bit.
RULES = {
    "too_few_words": "n_words < 20",
    "repeated_windows": "100 * n_repeat_words > 30 * n_words",
    "symbols": "10 * n_symbols > n_words",
    "repeated_lines": "100 * n_dup_lines > 40 * n_lines",
    "shouting": "n_upper >= 20 AND n_upper > n_lower",
    "word_length": "word_chars < 2 * n_words OR word_chars > 20 * n_words",
    "little_variety": "n_words >= 50 AND 100 * n_distinct < 15 * n_words",
}
#: Policies by version; one that has been used never changes.
POLICIES = {1: ("too_few_words", "repeated_windows"), 2: tuple(RULES)}

_SPACE, _SYMBOLS = b" \t\n\x0b\x0c\r", b"#*$%&|<>"
_UPPER, _LOWER = bytes(range(65, 91)), bytes(range(97, 123))


def measure(text: str | None) -> tuple[int, ...]:
    """The measures of one whole text, in the order of MEASURES."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    words = raw.split()
    n = len(words)
    holds = lambda chars: len(raw) - len(raw.translate(None, chars))
    lines = [line for line in raw.split(b"\n") if line.strip()]
    repeated = 0
    distinct = len(set(words))
    if n > WINDOW and distinct < n:
        windows = list(zip(*(words[i:] for i in range(WINDOW)), strict=False))
        if len(set(windows)) < len(windows):
            first: dict[tuple, int] = {}
            marks = bytearray(len(windows))
            for i, window in enumerate(windows):
                j = first.setdefault(window, i)
                if j != i:
                    marks[i] = marks[j] = 1
            end = 0
            for i, mark in enumerate(marks):
                if mark:
                    repeated += i + WINDOW - max(i, end)
                    end = i + WINDOW
    return n, len(text or "") - holds(_SPACE), holds(_SYMBOLS), len(lines) - len(set(lines)), repeated, len(lines), distinct, holds(_UPPER), holds(_LOWER)


def ledger(df: DataFrame, text: str = "text", keep_text: bool = True) -> DataFrame:
    """The rows with the measures and `failures`, the bits of the rules that they fail."""
    df = df.drop(*(c for c in (*MEASURES, "failures") if c != text))
    at = df.columns.index(text)
    kept = [i for i in range(len(df.columns)) if keep_text or i != at]
    schema = T.StructType([*(df.schema.fields[i] for i in kept), *(T.StructField(m, T.LongType(), False) for m in MEASURES)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [measure(x.as_py()) for x in batch.column(at)]
            columns = [pa.array(x, pa.int64()) for x in zip(*rows, strict=True)] if rows else [pa.array([], pa.int64())] * len(MEASURES)
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in kept), *columns], names=schema.names)

    bits = [F.when(F.expr(rule), F.lit(1 << bit)).otherwise(F.lit(0)).cast("long") for bit, rule in enumerate(RULES.values())]
    return df.mapInArrow(run, schema).withColumn("failures", sum(bits[1:], bits[0]))


def mask(policy: int | tuple[str, ...]) -> int:
    """The bits of a policy, by version or as a list of rules."""
    names = POLICIES[policy] if isinstance(policy, int) else policy
    return sum(1 << list(RULES).index(name) for name in names)


def passes(policy: int | tuple[str, ...], failures: str = "failures") -> Column:
    return F.col(failures).bitwiseAND(F.lit(mask(policy))) == 0


def ablation(rows: DataFrame, policy: int | tuple[str, ...]) -> DataFrame:
    """Per rule of a policy: how many fail it, how many only it, and how many would be kept without it.

    The ledger is first counted by its bits, of which there are 2 to the number of rules at most."""
    names = list(RULES)
    chosen = [n for n in names if mask(policy) >> names.index(n) & 1]
    counts = rows.groupBy(F.col("failures").bitwiseAND(F.lit(mask(policy))).alias("bits")).agg(F.count("*").alias("n"))
    rules = F.explode(F.array(*(F.struct(F.lit(n).alias("rule"), F.lit(1 << names.index(n)).cast("long").alias("bit")) for n in chosen))).alias("r")
    out = counts.select("bits", "n", rules).select("bits", "n", "r.rule", "r.bit")
    count = lambda cond: F.coalesce(F.sum(F.when(cond, F.col("n"))), F.lit(0))
    return out.groupBy("rule").agg(
        count(F.col("bits").bitwiseAND(F.col("bit")) != 0).alias("n_fail"),
        count(F.col("bits") == F.col("bit")).alias("n_only"),
        count((F.col("bits") == 0) | (F.col("bits") == F.col("bit"))).alias("n_kept_without"),
    )
