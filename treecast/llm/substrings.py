"""Exact repeats of passages by fixed-block anchors.

Of two blocks side by side, every window of `window` words holds one wholly, if blocks have half the window's length.
So every repeated window has an anchor: a block of one document that stands, at any place, in the other copy. The index
holds the non-overlapping blocks of all documents; every rolling window of a block's length probes it. Around each hit
the repeat is extended both ways: the windows of full length that hold the hit are looked up in turn, and those that
start at two places or more, joined where they overlap, are the maximal exact repeats.

Documents are dealt to shards of about 8 MB by a hash of id and text. A shard sends each hash once, however often a
passage stands there, packed by bucket of the hash; a bucket answers each shard with its hits. So neither a passage that
a third of all documents share nor a group of copies makes any task larger, and pairs are never formed.

Defined cases: a null text has no words; rows repeated with the same id and text are copies of each other; an empty
table gives an empty result; the words are kept unchanged and joined by one space.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treecast.llm import common, words

WINDOW = 35
SHARD_BYTES = 8_000_000
#: Hashes that one bucket holds, about; bounds its memory at any size of the input.
BUCKET = 6_000_000
_LOW = np.uint64((1 << 38) - 1)
_TWO, _BLOCK = np.uint64(1), np.uint64(2)


def _pack5(x: np.ndarray) -> bytes:
    return x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :5].tobytes()


def _unpack5(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(raw, np.uint8).reshape(-1, 5)
    return out.view("<u8").reshape(-1)


def _bucket(x: np.ndarray, n: int) -> np.ndarray:
    return ((x >> np.uint64(38)) * np.uint64(n) >> np.uint64(26)).astype(np.int64)


def _hashed(texts: pa.ChunkedArray) -> tuple[list[list[bytes]], np.ndarray, np.ndarray]:
    own = [words.split(t) for t in texts.to_pylist()]
    both, counts = words.hashes(own)
    return own, np.ascontiguousarray(both), counts


def _probes(both: np.ndarray, counts: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, texts and hashes of all rolling windows of a block's length in texts that hold a whole window."""
    size = (window + 1) // 2
    starts, text = words.inside(counts, size)
    long = counts[text] >= window
    starts, text = starts[long], text[long]
    return starts, text, words.windows(both[0], size)[starts] if len(starts) else np.empty(0, np.uint64)


def _rows(buckets: np.ndarray, shard: int, pack: Callable[[slice], bytes]) -> pa.Table:
    """A row for each run of equal buckets."""
    marks = np.flatnonzero(np.diff(buckets, prepend=-1))
    ends = np.append(marks[1:], len(buckets)) if len(marks) else marks
    return pa.table({"bucket": pa.array(buckets[marks], pa.int32()), "shard": pa.array(np.full(len(marks), shard), pa.int32()), "hashes": pa.array([pack(slice(a, b)) for a, b in zip(marks, ends, strict=True)], pa.binary())})


PACKED = "bucket int, shard int, hashes binary"


def _index(window: int, n_buckets: int) -> Callable[[pa.Table], pa.Table]:
    """A shard's blocks and probes: each hash once, with marks for "twice or more here" and "a block here"."""

    def run(table: pa.Table) -> pa.Table:
        _, both, counts = _hashed(table["text"])
        starts, text, value = _probes(both, counts, window)
        if not len(value):
            return _rows(np.empty(0, np.int64), 0, lambda _: b"")
        size = (window + 1) // 2
        begin = np.cumsum(counts) - counts
        block = (starts - begin[text]) % size == 0
        key = _bucket(value, n_buckets).astype(np.uint64) << np.uint64(38) | value & _LOW
        order = np.argsort(key)
        key, block = key[order], block[order]
        at = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        held = np.diff(np.append(at, len(key)))
        marks = (held > 1) * _TWO + np.maximum.reduceat(block, at) * _BLOCK
        packed = (key[at] & _LOW) << np.uint64(2) | marks.astype(np.uint64)
        return _rows((key[at] >> np.uint64(38)).astype(np.int64), table["shard"][0].as_py(), lambda s: _pack5(packed[s]))

    return run


def _hits(table: pa.Table) -> pa.Table:
    """In one bucket: the hashes that are a block somewhere and start at two places or more, for each shard that has them."""
    shards, held = table["shard"].to_pylist(), [_unpack5(x) for x in table["hashes"].to_pylist()]
    everything = np.sort(np.concatenate(held))
    value = everything >> np.uint64(2)
    at = np.flatnonzero(np.concatenate([[True], value[1:] != value[:-1]]))
    marks = np.bitwise_or.reduceat(everything & np.uint64(3), at)
    hot = value[at][((np.diff(np.append(at, len(value))) > 1) | (marks & _TWO > 0)) & (marks & _BLOCK > 0)]
    out = [(s, _pack5(own)) for s, x in zip(shards, held, strict=True) if len(own := _among(x >> np.uint64(2), hot))]
    return pa.table({"bucket": pa.array([table["bucket"][0].as_py()] * len(out), pa.int32()), "shard": pa.array([s for s, _ in out], pa.int32()), "hashes": pa.array([h for _, h in out], pa.binary())})


def _among(x: np.ndarray, of: np.ndarray) -> np.ndarray:
    return x[_has(of, x)]


def _has(of: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Whether the sorted array `of` has each x."""
    if not len(of):
        return np.zeros(len(x), bool)
    at = np.minimum(np.searchsorted(of, x), len(of) - 1)
    return of[at] == x


def _full(both: np.ndarray, starts: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """80 bits of each window of full length."""
    return words.windows(both[0], window)[starts], words.windows(both[1], window, 1)[starts] & np.uint64(0xFFFF)


def _pack10(low: np.ndarray, high: np.ndarray, marks: np.ndarray | None = None) -> bytes:
    out = np.zeros((len(low), 10 + (marks is not None)), np.uint8)
    out[:, :8] = low.astype("<u8").view(np.uint8).reshape(-1, 8)
    out[:, 8:10] = high.astype("<u2").view(np.uint8).reshape(-1, 2)
    if marks is not None:
        out[:, 10] = marks
    return out.tobytes()


def _unpack10(raw: bytes, wide: int = 10) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    table = np.frombuffer(raw, np.uint8).reshape(-1, wide)
    return np.ascontiguousarray(table[:, :8]).view("<u8").reshape(-1), np.ascontiguousarray(table[:, 8:10]).view("<u2").reshape(-1), table[:, wide - 1]


def _extend(window: int, n_buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """The windows of full length that hold a hit of the shard: each once, with the mark "twice or more here"."""

    def run(docs: pa.Table, hits: pa.Table) -> pa.Table:
        none = _rows(np.empty(0, np.int64), 0, lambda _: b"")
        if not docs.num_rows or not hits.num_rows:
            return none
        hot: dict[int, np.ndarray] = {}
        for b, raw in zip(hits["bucket"].to_pylist(), hits["hashes"].to_pylist(), strict=True):
            hot[b] = _unpack5(raw)
        _, both, counts = _hashed(docs["text"])
        starts, _, value = _probes(both, counts, window)
        wanted = np.sort(np.concatenate([np.uint64(b) << np.uint64(38) | x for b, x in hot.items()]))
        hit = np.zeros(int(counts.sum()) + 1, np.int64)
        hit[starts[_has(wanted, _bucket(value, n_buckets).astype(np.uint64) << np.uint64(38) | value & _LOW)]] = 1
        sums = np.concatenate([[0], np.cumsum(hit)])
        full, _ = words.inside(counts, window)
        full = full[sums[full + window - (window + 1) // 2 + 1] > sums[full]]
        if not len(full):
            return none
        low, high = _full(both, full, window)
        bucket = _bucket(words.mix(low), n_buckets)
        order = np.lexsort((high, low, bucket))
        low, high, bucket = low[order], high[order], bucket[order]
        at = np.flatnonzero(np.concatenate([[True], (low[1:] != low[:-1]) | (high[1:] != high[:-1])]))
        marks = (np.diff(np.append(at, len(low))) > 1).astype(np.uint8)
        low, high = low[at], high[at]
        return _rows(bucket[at], docs["shard"][0].as_py(), lambda s: _pack10(low[s], high[s], marks[s]))

    return run


def _repeats(table: pa.Table) -> pa.Table:
    """In one bucket: the windows that start at two places or more, for each shard that has them."""
    shards, held = table["shard"].to_pylist(), [_unpack10(x, 11) for x in table["hashes"].to_pylist()]
    low, high, marks = (np.concatenate(x) for x in zip(*held, strict=True))
    owner = np.repeat(np.arange(len(held)), [len(x[0]) for x in held])
    order = np.lexsort((high, low))
    new = np.ones(len(order), bool)
    a, b = low[order], high[order]
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    at = np.flatnonzero(new)
    twice = (np.diff(np.append(at, len(order))) > 1) | (np.maximum.reduceat(marks[order], at) > 0)
    repeated = np.zeros(len(order), bool)
    repeated[order] = np.repeat(twice, np.diff(np.append(at, len(order))))
    cuts = np.searchsorted(owner, np.arange(len(held) + 1))
    out = []
    for i, s in enumerate(shards):
        own = np.flatnonzero(repeated[cuts[i] : cuts[i + 1]]) + cuts[i]
        if len(own):
            out.append((s, _pack10(low[own], high[own])))
    return pa.table({"bucket": pa.array([table["bucket"][0].as_py()] * len(out), pa.int32()), "shard": pa.array([s for s, _ in out], pa.int32()), "hashes": pa.array([h for _, h in out], pa.binary())})


def _remove(window: int, names: list[str]) -> Callable[[pa.Table, pa.Table], pa.Table]:
    """The documents of a shard without the words that repeated windows cover."""

    def run(docs: pa.Table, repeats: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return pa.table({"row": docs["row"], "n_words": pa.array([], pa.int64()), "n_removed": pa.array([], pa.int64()), "kept": pa.array([], pa.string())})
        own, both, counts = _hashed(docs["text"])
        covered = np.zeros(int(counts.sum()) + 1, np.int64)
        if repeats.num_rows:
            low, high, _ = _unpack10(b"".join(repeats["hashes"].to_pylist()))
            order = np.lexsort((high, low))
            low, high = low[order], high[order]
            full, _ = words.inside(counts, window)
            if len(full):
                a, b = _full(both, full, window)
                at, end = np.searchsorted(low, a), np.searchsorted(low, a, side="right")
                found = np.zeros(len(full), bool)
                while (open_ := at < end).any():  # more than one turn only where two windows agree in 64 of 80 bits
                    k = np.flatnonzero(open_)
                    found[k] |= high[at[k]] == b[k]
                    at = at + 1
                np.add.at(covered, full[found], 1)
                np.add.at(covered, full[found] + window, -1)
        gone = np.cumsum(covered) > 0
        ends = np.cumsum(counts)
        kept, removed = [], []
        for w, a, b in zip(own, (ends - counts).tolist(), ends.tolist(), strict=True):
            out = gone[a:b]
            n = int(out.sum())
            removed.append(n)
            kept.append(b" ".join(w if not n else [x for x, g in zip(w, out.tolist(), strict=True) if not g]).decode("utf-8", "surrogatepass"))
        return pa.table({"row": docs["row"], "n_words": pa.array(counts, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept": pa.array(kept, pa.string())})

    return run


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW) -> DataFrame:
    """Columns of df but its text (in a struct `row`), n_words, n_removed, and kept: what is left, joined by spaces."""
    n_bytes = df.agg(F.coalesce(F.sum(F.octet_length(text_col)), F.lit(0))).first()[0]
    n_shards, n_buckets = common.sized_partitions(n_bytes, SHARD_BYTES), common.sized_partitions(n_bytes / 6, BUCKET)
    others = [c for c in df.columns if c != text_col]
    keyed = df.select(F.struct(*others).alias("row"), F.col(text_col).alias("text"), *common.doc_key(id_col, text_col))
    docs = keyed.select(F.pmod(F.xxhash64("k_id", "k_text"), F.lit(n_shards)).cast("int").alias("shard"), "row", "text").repartition(n_shards, "shard")
    # Twice as many partitions as buckets, so that hardly any task gets several, whatever the session's default.
    answer = lambda sent, run: sent.repartition(2 * n_buckets, "bucket").groupBy("bucket").applyInArrow(run, PACKED).groupBy("shard")
    hits = answer(docs.groupBy("shard").applyInArrow(_index(window, n_buckets), PACKED), _hits)
    repeats = answer(docs.groupBy("shard").cogroup(hits).applyInArrow(_extend(window, n_buckets), PACKED), _repeats)
    out = docs.select("row").schema.simpleString()[len("struct<") : -1].replace("row:", "row ", 1)
    return docs.groupBy("shard").cogroup(repeats).applyInArrow(_remove(window, others), f"{out}, n_words long, n_removed long, kept string")
