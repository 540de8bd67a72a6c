"""Packing token sequences by bin completion.

Tokenised documents are cut into pieces; a piece of full length is a sequence by itself. The others are dealt evenly to
packing tasks of a bounded number of pieces, and each task packs its own by branch and bound: take the largest piece
that is left, enumerate the undominated ways to fill the room beside it, go on with the fullest first, and give up a
branch once the waste so far rules out a better result. A best-fit solution is the incumbent from the start; the search
ends at the lower bound or when its node budget is used up, and the best solution found stands.

Defined cases: a null text is empty and consists of the end token alone; repeated rows are packed each; an empty table
gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from treecast.llm import common
from treecast.llm.bpe import Encoder, Vocabulary, shards

CAPACITY = 1024
#: Pieces that one packing task gets: bounds its memory and time at any size of the input.
PIECES = 200_000
#: Steps of the search in one task.
NODES = 20_000
PIECE_SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long"


def cut_pieces(n: int, capacity: int = CAPACITY) -> list[tuple[int, int]]:
    """Start and length of the pieces of n tokens: only the first may be shorter than the capacity."""
    head = n % capacity or min(n, capacity)
    starts = [0, *range(head, n, capacity)]
    return [(a, (b - a)) for a, b in zip(starts, [*starts[1:], n], strict=True)]


def pieces(df: DataFrame, vocabulary: Vocabulary, end_token: int, special: dict[str, int], capacity: int = CAPACITY, with_ids: bool = False) -> DataFrame:
    """One row per piece of each document (columns doc_id and text): place in the document, length, checksum, and the
    ids themselves as a binary of little-endian unsigned 32-bit integers if asked for."""
    held = df.sparkSession.sparkContext.broadcast(vocabulary.plain())  # bounded: one vocabulary file
    names = ["doc_id", "piece", "start", "length", "ids_crc32", *["ids"] * with_ids]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), *[pa.binary()] * with_ids]
    tail = np.array([end_token], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(*held.value), special)
        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, part in shards(batch.column(1).cast(pa.large_string())):
                for a, ids, counts in encoder.shard(part):
                    raw = memoryview(np.ascontiguousarray(ids, "<u4").tobytes())
                    at, rows = 0, []
                    for key, n in zip(keys[first + a :], counts.tolist(), strict=False):
                        whole = bytes(raw[at * 4 : (at + n) * 4]) + tail
                        at += n
                        for k, (start, length) in enumerate(cut_pieces(n + 1, capacity)):
                            own = whole[start * 4 : (start + length) * 4]
                            rows.append((key, k, start, length, zlib.crc32(own), *[own] * with_ids))
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    return df.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, PIECE_SCHEMA + ", ids binary" * with_ids)


def lower_bound(counts: np.ndarray, capacity: int) -> int:
    """No packing needs fewer bins: the best of the bounds by which small pieces can't share with large ones."""
    sizes = np.arange(len(counts))
    best = -(-int((counts * sizes).sum()) // capacity)
    for small in range(0, capacity // 2 + 1):
        alone = counts[capacity - small + 1 :].sum()
        half = slice(capacity // 2 + 1, capacity - small + 1)
        rest = slice(small, capacity // 2 + 1)
        free = int(counts[half].sum()) * capacity - int((counts[half] * sizes[half]).sum())
        need = int((counts[rest] * sizes[rest]).sum()) - free
        best = max(best, int(alone + counts[half].sum()) + max(0, -(-need // capacity)))
    return best


def best_fit(counts: np.ndarray, capacity: int) -> list[list[int]]:
    """Pieces in falling order, each into the fullest bin that takes it."""
    bins: list[list[int]] = []
    by_room: list[list[int]] = [[] for _ in range(capacity + 1)]
    rooms = 0  # bit r: some bin has room r
    for size in range(len(counts) - 1, 0, -1):
        for _ in range(int(counts[size])):
            fits = rooms >> size
            if fits:
                room = size + (fits & -fits).bit_length() - 1
                k = by_room[room].pop()
                if not by_room[room]:
                    rooms &= ~(1 << room)
            else:
                room, k = capacity, len(bins)
                bins.append([])
            bins[k].append(size)
            by_room[room - size].append(k)
            if room > size:
                rooms |= 1 << (room - size)
    return bins


def dominated(a: tuple[int, ...], b: tuple[int, ...]) -> bool:
    """Whether b is at least as good a filling as a: a's pieces can be laid into the places of b's."""
    if not a:
        return True
    places = sorted(b)

    def lay(rest: tuple[int, ...], room: list[int]) -> bool:
        if not rest:
            return True
        tried = set()
        for i, r in enumerate(room):
            if r >= rest[0] and r not in tried:
                tried.add(r)
                if lay(rest[1:], [*room[:i], r - rest[0], *room[i + 1 :]]):
                    return True
        return False

    return lay(tuple(sorted(a, reverse=True)), places)


def completions(counts: np.ndarray, present: list[int], room: int, most: int = 24) -> list[tuple[int, ...]]:
    """Undominated fillings of a room, fullest first. present: sizes that are left, falling. Stops at a perfect one."""
    found: list[tuple[int, ...]] = []
    steps = 0

    def walk(at: int, left: int, chosen: tuple[int, ...]) -> bool:
        nonlocal steps
        steps += 1
        more = False
        for i in range(at, len(present)):
            size = present[i]
            if size > left or chosen.count(size) >= counts[size]:
                continue
            more = True
            if walk(i, left - size, (*chosen, size)):
                return True
            if steps > 20 * most or len(found) >= 4 * most:
                break
        if not more:
            found.append(chosen)
            return left == 0
        return False

    if walk(0, room, ()):
        return [found[-1]]
    ranked = sorted(set(found), key=lambda c: (-sum(c), len(c)))[:most]
    kept: list[tuple[int, ...]] = []
    for c in ranked:
        if len(c) > 5 or not any(len(k) <= 5 and dominated(c, k) for k in kept):
            kept.append(c)
    return kept or [()]


def complete_bins(counts: np.ndarray, capacity: int = CAPACITY, nodes: int = NODES) -> list[list[int]]:
    """The sizes in each bin. counts[s]: pieces of size s."""
    best = best_fit(counts, capacity)
    bound = lower_bound(counts, capacity)
    total = int((counts * np.arange(len(counts))).sum())
    left = counts.copy()
    present = [s for s in range(len(counts) - 1, 0, -1) if counts[s]]
    waste, steps = 0, 0
    path: list[tuple[list[int], list[tuple[int, ...]]]] = []  # the bin on this level, the fillings still to try

    def put(own: list[int], sign: int) -> None:
        for s in own:
            left[s] -= sign
            if sign > 0 and left[s] == 0:
                present.remove(s)
            elif sign < 0 and left[s] == 1:
                at = next((i for i, x in enumerate(present) if x < s), len(present))
                present.insert(at, s)

    while len(best) > bound:
        if present and steps < nodes + len(best):
            largest = present[0]
            left[largest] -= 1
            ways = completions(left, [s for s in present if s != largest or left[s] > 0], capacity - largest)
            left[largest] += 1
            steps += 1
            path.append(([], [(largest, *w) for w in reversed(ways)]))
        elif not present and len(path) < len(best):
            best = [list(own) for own, _ in path]
            continue
        elif steps >= nodes + len(best):
            break
        while path:  # the next filling on the deepest level that has one
            own, ways = path[-1]
            if own:
                put(own, -1)
                waste -= capacity - sum(own)
                own.clear()
            allowed = (len(best) - 1) * capacity - total
            while ways:
                way = ways.pop()
                if waste + capacity - sum(way) <= allowed:
                    own.extend(way)
                    put(own, 1)
                    waste += capacity - sum(own)
                    break
            if own:
                break
            path.pop()
        if not path:
            break
    return best


def pack(df: DataFrame, capacity: int = CAPACITY, per_task: int = PIECES) -> DataFrame:
    """Add sequence_id and offset to a table of pieces (column length). The table is read twice: give a stored one."""
    spark = df.sparkSession
    short = df.filter(F.col("length") < capacity)
    tasks = max(1, -(-short.count() // per_task))
    schema = T.StructType([*df.schema.fields, T.StructField("sequence_id", T.LongType()), T.StructField("offset", T.LongType())])
    at = df.columns.index("length")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        held = list(batches)
        if not held:
            return
        rows = pa.Table.from_batches(held).combine_chunks()
        sizes = rows.column(at).to_numpy()
        waiting: list[list[int]] = [[] for _ in range(capacity)]
        for i, size in enumerate(sizes.tolist()):
            waiting[size].append(i)
        sequence, offset = np.empty(len(sizes), np.int64), np.empty(len(sizes), np.int64)
        base = TaskContext.get().partitionId() << 40
        for k, own in enumerate(complete_bins(np.bincount(sizes, minlength=capacity), capacity)):
            place = 0
            for size in own:
                i = waiting[size].pop()
                sequence[i], offset[i] = base + k, place
                place += size
        rows = rows.append_column("sequence_id", pa.array(sequence)).append_column("offset", pa.array(offset))
        yield from rows.to_batches(max_chunksize=20_000)

    packed = short.repartition(tasks).mapInArrow(run, schema)
    full = df.filter(F.col("length") >= capacity).select("*", (-1 - F.monotonically_increasing_id()).alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    return packed.unionByName(full)


def pack_documents(docs: DataFrame, vocabulary: Vocabulary, end_token: int = 2, special: dict[str, int] | None = None, capacity: int = CAPACITY) -> DataFrame:
    """Tokenise, cut and pack documents (columns doc_id and text)."""
    return pack(common.cut(pieces(docs, vocabulary, end_token, special or {}, capacity), "pieces"), capacity)
