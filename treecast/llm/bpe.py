"""Byte-level BPE by corpus-level merge replay.

The distinct words of a shard of the corpus are laid out in one flat array of symbols. An inverted index leads from
the rank of a symbol pair to the positions in words where that pair stands; ranks are replayed in order, each once over
all its positions, and a merge touches only the two neighbouring pairs of its position, which enter the index under
their own ranks. Words whose merges make a pair of a lower rank than the one being replayed (possible where a
vocabulary reaches the same bytes on several ways) are finished one by one.

A shard is a part of an Arrow batch; memory is bounded by its size, there is no shuffle, and a lost task is simply run
again. Results: a null text counts as empty and has no ids; ids are kept as a binary of little-endian unsigned 32-bit
integers (`ids_array` makes an array of them). Other columns, whatever their names, pass through untouched.
"""

from __future__ import annotations

import base64
import heapq
import json
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

NONE = np.int32(2**31 - 1)
#: Texts of a shard together have about this many bytes at most (one longer text is a shard of its own).
SHARD_BYTES = 8_000_000
#: Bytes of pieces and ids that an encoder keeps from shard to shard before it begins anew.
KNOWN_BYTES = 50_000_000
#: Rows that are decoded in one go.
DECODE_ROWS = 1000
#: White space of any kind (a superset of what patterns call white space), a space, then white space or the end:
#: only there can a match of the pattern reach over the start of a space-led piece.
_SPACES = r"[\s\x{0b}\x{1c}-\x{1f}\x{85}\p{Z}]"
ACROSS = f"{_SPACES} (?:{_SPACES}|\\z)"


@dataclass(frozen=True)
class Vocabulary:
    """Pair table and tokens. pair_keys: sorted left * 2**32 + right; for each its merge rank and the merged id."""

    tokens: list[bytes]
    pair_keys: np.ndarray
    pair_ranks: np.ndarray
    pair_ids: np.ndarray
    byte_ids: np.ndarray
    whole_words: bool  # a word that is a token by itself needs no merges
    pattern: str

    def plain(self) -> tuple:
        """Lists, arrays and strings alone: what a broadcast pickles must not name this package, which executors may
        lack. `Vocabulary(*plain)` makes it again."""
        return self.tokens, self.pair_keys, self.pair_ranks, self.pair_ids, self.byte_ids, self.whole_words, self.pattern

    @staticmethod
    def _pairs(found: dict[tuple[int, int], tuple[int, int]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        keys = np.array([a << 32 | b for a, b in found], np.int64)
        order = np.argsort(keys)
        made = np.array(list(found.values()), np.int32).reshape(-1, 2)
        return keys[order], made[order, 0], made[order, 1]

    @classmethod
    def from_ranks(cls, content: bytes, pattern: str) -> Vocabulary:
        """From a file of lines `base64 rank`: a pair merges if its bytes are a token, at that token's rank."""
        ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in content.splitlines() if line)}
        found = {}
        for word, rank in ranks.items():
            for cut in range(1, len(word)):
                left, right = ranks.get(word[:cut]), ranks.get(word[cut:])
                if left is not None and right is not None:
                    found[left, right] = (rank, rank)
        tokens = [b""] * (max(ranks.values()) + 1)
        for word, rank in ranks.items():
            tokens[rank] = word
        return cls(tokens, *cls._pairs(found), np.array([ranks[bytes([b])] for b in range(256)], np.int32), True, pattern)

    @classmethod
    def from_json(cls, content: bytes, pattern: str) -> Vocabulary:
        """From a tokenizer's JSON: merges are listed in rank order."""
        model = json.loads(content)["model"]
        letters = _byte_letters()
        to_bytes = {c: b for b, c in enumerate(letters)}
        vocab = model["vocab"]
        tokens = [b""] * (max(vocab.values()) + 1)
        for word, i in vocab.items():
            tokens[i] = bytes(to_bytes[c] for c in word) if all(c in to_bytes for c in word) else word.encode()
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        found = {(vocab[a], vocab[b]): (rank, vocab[a + b]) for rank, (a, b) in enumerate(merges)}
        return cls(tokens, *cls._pairs(found), np.array([vocab[c] for c in letters], np.int32), bool(model.get("ignore_merges")), pattern)


def _byte_letters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    shown = [*range(ord("!"), ord("~") + 1), *range(ord("¡"), ord("¬") + 1), *range(ord("®"), ord("ÿ") + 1)]
    letters, spare = {b: chr(b) for b in shown}, 256
    for b in range(256):
        if b not in letters:
            letters[b], spare = chr(spare), spare + 1
    return [letters[b] for b in range(256)]


def ragged(starts: np.ndarray, lengths: np.ndarray, values: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of the given rows one after another, and the length of each row."""
    each = lengths[rows]
    ends = np.cumsum(each)
    total = int(ends[-1]) if len(ends) else 0
    return values[np.arange(total) + np.repeat(starts[rows] - ends + each, each)], each


class Replay:
    """Applies all merges of a vocabulary to many words at once."""

    def __init__(self, vocabulary: Vocabulary) -> None:
        self.v = vocabulary
        ids = vocabulary.byte_ids.astype(np.int64)
        self.first = self.lookup(np.repeat(ids, 256), np.tile(ids, 256))[0].reshape(256, 256)
        self.whole = {w: i for i, w in enumerate(vocabulary.tokens) if w} if vocabulary.whole_words else {}

    def lookup(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rank (NONE where no merge) and merged id of symbol pairs."""
        keys = left.astype(np.int64) << 32 | right
        at = np.minimum(np.searchsorted(self.v.pair_keys, keys), len(self.v.pair_keys) - 1)
        hit = self.v.pair_keys[at] == keys
        return np.where(hit, self.v.pair_ranks[at], NONE), self.v.pair_ids[at]

    def words(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts, lengths and ids of the encoded words."""
        sizes = np.array([len(w) for w in words], np.int64)
        raw = np.frombuffer(b"".join(words), np.uint8)
        starts = np.cumsum(sizes) - sizes
        n = len(raw)
        token = self.v.byte_ids[raw]
        word = np.repeat(np.arange(len(words), dtype=np.int32), sizes)
        after = np.arange(1, n + 1, dtype=np.int32)
        before = np.arange(-1, n - 1, dtype=np.int32)
        ends = (starts + sizes - 1)[sizes > 0]
        after[ends] = -1
        before[starts[sizes > 0]] = -1
        rank = np.full(n, NONE, np.int32)
        if n > 1:
            rank[:-1] = self.first[raw[:-1], raw[1:]]
        rank[ends] = NONE
        odd = self._replay(token, word, after, before, rank)
        alive = token >= 0
        out, held = token[alive], np.bincount(word[alive], minlength=len(words))
        at = np.cumsum(held) - held
        redo = {int(i): self.one(words[i]) for i in odd}
        redo |= {i: [t] for i, w in enumerate(words) if (t := self.whole.get(w)) is not None} if self.whole else {}
        if redo:
            rows = np.fromiter(redo, np.int64, len(redo))
            extra = np.fromiter((t for ids in redo.values() for t in ids), np.int32)
            counts = np.array([len(ids) for ids in redo.values()], np.int64)
            at[rows], held[rows] = len(out) + np.cumsum(counts) - counts, counts
            out = np.concatenate([out, extra])
        return at, held, out

    def _replay(self, token, word, after, before, rank) -> set[int]:
        """Merge in place, dead symbols become -1; returns the words to redo one by one."""
        order = np.flatnonzero(rank < NONE)
        ranks = rank[order]
        by = np.argsort(ranks.astype(np.uint16) if len(self.v.tokens) <= 65536 else ranks, kind="stable")
        order, ranks = order[by], ranks[by]
        cuts = np.flatnonzero(np.diff(ranks, prepend=-1))
        index: dict[int, list[np.ndarray]] = {int(r): [p] for r, p in zip(ranks[cuts], np.split(order, cuts[1:]), strict=False)} if len(ranks) else {}
        heap, odd = list(index), set()
        heapq.heapify(heap)
        while heap:
            now = heapq.heappop(heap)
            lists = index.pop(now)
            at = lists[0] if len(lists) == 1 else np.unique(np.concatenate(lists))
            at = at[rank[at] == now]
            if not len(at):
                continue
            if len(at) > 1:  # where pairs overlap, the first of them merges, then every other one
                chained = np.concatenate([[False], after[at[:-1]] == at[1:]])
                if chained.any():
                    step = np.arange(len(at))
                    head = np.maximum.accumulate(np.where(chained, 0, step))
                    at = at[(step - head) % 2 == 0]
            gone = after[at]
            token[at] = self.lookup(token[at], token[gone])[1]
            token[gone], rank[gone] = -1, NONE
            beyond = after[gone]
            after[at] = beyond
            linked = beyond >= 0
            before[beyond[linked]] = at[linked]
            rank[at] = NONE
            left = before[at]
            touched = np.concatenate([at[linked], left[left >= 0]])
            if not len(touched):
                continue
            fresh = self.lookup(token[touched], token[after[touched]])[0]
            rank[touched] = fresh
            real = fresh < NONE
            touched, fresh = touched[real], fresh[real]
            if not len(touched):
                continue
            if (low := fresh < now).any():
                odd.update(word[touched[low]].tolist())
            if len(fresh) > 1:
                by = np.argsort(fresh, kind="stable")
                touched, fresh = touched[by], fresh[by]
            marks = np.flatnonzero(np.diff(fresh)) + 1
            for a, b in zip([0, *marks.tolist()], [*marks.tolist(), len(fresh)], strict=True):
                r = int(fresh[a])
                if r in index:
                    index[r].append(touched[a:b])
                else:
                    index[r] = [touched[a:b]]
                    heapq.heappush(heap, r)
        return odd

    def one(self, word: bytes) -> list[int]:
        """One word by itself: always the leftmost pair of the lowest rank."""
        token = [int(self.v.byte_ids[b]) for b in word]
        after, before = [*range(1, len(word)), -1], [*range(-1, len(word) - 1)]
        pairs = dict(zip(self.v.pair_keys.tolist(), zip(self.v.pair_ranks.tolist(), self.v.pair_ids.tolist(), strict=True), strict=True)) if not hasattr(self, "_pairs") else self._pairs
        self._pairs = pairs
        made = lambda i: pairs.get(token[i] << 32 | token[after[i]]) if i >= 0 and after[i] >= 0 and token[i] >= 0 else None
        heap = [(m[0], i, token[i], token[after[i]]) for i in range(len(word)) if (m := made(i))]
        heapq.heapify(heap)
        while heap:
            _, i, a, b = heapq.heappop(heap)
            if token[i] != a or after[i] < 0 or token[after[i]] != b:
                continue
            j = after[i]
            token[i], token[j], after[i] = made(i)[1], -1, after[j]
            if after[i] >= 0:
                before[after[i]] = i
            for k in (before[i], i):
                if m := made(k):
                    heapq.heappush(heap, (m[0], k, token[k], token[after[k]]))
        return [t for t in token if t >= 0]


class Encoder:
    """Encodes a column of texts: distinct pieces, their distinct words, one replay, and the way back."""

    def __init__(self, vocabulary: Vocabulary, special: dict[str, int] | None = None) -> None:
        import regex

        self.replay, self.pattern = Replay(vocabulary), regex.compile(vocabulary.pattern)
        self.special = special or {}
        self.split = regex.compile("(" + "|".join(map(regex.escape, self.special)) + ")") if self.special else None
        self.known: tuple | None = None  # pieces, and their starts, lengths and ids

    def pieces(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Starts, lengths and ids of pieces, through their distinct words."""
        find, counts, words = self.pattern.findall, [], []
        marked: dict[int, int] = {}
        special = self.split is not None and {i for i, piece in enumerate(pieces) if any(w in piece for w in self.special)}
        for i, piece in enumerate(pieces):
            if special and i in special:
                found = []
                for k, part in enumerate(self.split.split(piece)):
                    if k % 2:
                        marked[len(words) + len(found)] = self.special[part]
                        found.append("")
                    else:
                        found += find(part)
            else:
                found = find(piece)
            counts.append(len(found))
            words += found
        coded = pa.array(words, pa.large_string()).dictionary_encode()
        starts, lengths, ids = self.replay.words([w.encode() for w in coded.dictionary.to_pylist()])
        rows = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        if marked:
            starts, lengths = np.concatenate([starts, len(ids) + np.arange(len(marked))]), np.concatenate([lengths, np.ones(len(marked), np.int64)])
            ids = np.concatenate([ids, np.fromiter(marked.values(), np.int32, len(marked))])
            rows[np.fromiter(marked, np.int64, len(marked))] = len(starts) - len(marked) + np.arange(len(marked))
        ids, each = ragged(starts, lengths, ids, rows)
        ends = np.concatenate([[0], np.cumsum(each)])
        counts = np.array(counts, np.int64)
        last = np.cumsum(counts)
        lengths = ends[last] - ends[last - counts]
        return ends[last - counts], lengths, ids

    def _once(self, names: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The same for pieces of which earlier shards may have had some, which are not encoded again; and where each
        piece stands."""
        if self.known is None or sum(x.nbytes for x in self.known) > KNOWN_BYTES:
            none = np.empty(0, np.int64)
            self.known = pa.array([], names.type), none, none, np.empty(0, np.int32)
        fresh = names.filter(pc.is_null(pc.index_in(names, self.known[0])))
        if len(fresh):
            held, *had = self.known
            starts, lengths, ids = self.pieces(fresh.to_pylist())
            starts = starts + len(had[2])
            self.known = pa.concat_arrays([held, fresh]), *(np.concatenate(x) for x in zip(had, (starts, lengths, ids), strict=True))
        return *self.known[1:], pc.index_in(names, self.known[0]).to_numpy(zero_copy_only=False).astype(np.int64)

    def shard(self, texts: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """For slices of the texts: the first row, the ids of its rows, and their counts."""
        texts = pc.fill_null(texts.cast(pa.large_string()), "")
        whole = pc.match_substring_regex(texts, ACROSS)
        if self.special:
            for word in self.special:
                whole = pc.or_(whole, pc.match_substring(texts, word))
        parts = pc.split_pattern(texts, " ")
        if pc.any(whole).as_py():
            alone = pa.LargeListArray.from_arrays(pa.array(np.arange(len(texts) + 1), pa.int64()), texts)
            parts = pc.if_else(whole, alone, parts.cast(alone.type))
        flat = parts.flatten()
        counts = pc.list_value_length(parts).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = flat.dictionary_encode()
        rows = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64) * 2 + 1
        ends = np.cumsum(counts)
        rows[(ends - counts)[counts > 0]] -= 1  # a text's first piece has no space before it
        seen = np.zeros(2 * len(coded.dictionary), bool)
        seen[rows] = True
        rows = (np.cumsum(seen) - 1)[rows]
        used = np.flatnonzero(seen)
        names = coded.dictionary.take(pa.array(used >> 1))
        names = pc.if_else(pa.array(used & 1 == 1), pc.binary_join_element_wise(pa.scalar("", names.type), names, pa.scalar(" ", names.type)), names)
        starts, lengths, ids, names = self._once(names)
        rows = names[rows]
        step = max(1, int(2_000_000 * len(texts) / max(1, int(lengths[rows].sum()))))
        for a in range(0, len(texts), step):
            b = min(a + step, len(texts))
            own = rows[ends[a] - counts[a] : ends[b - 1]]
            got, each = ragged(starts, lengths, ids, own)
            sums = np.concatenate([[0], np.cumsum(each)])
            stops = ends[a:b] - (ends[a] - counts[a])
            yield a, got, sums[stops] - sums[stops - counts[a:b]]


def shards(texts: pa.Array, most: int = SHARD_BYTES) -> Iterator[tuple[int, pa.Array]]:
    """Slices of about `most` bytes."""
    sizes = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    a = 0
    while a < len(texts):
        b = max(a + 1, int(np.searchsorted(sizes, (sizes[a - 1] if a else 0) + most)))
        yield a, texts.slice(a, b - a)
        a = b


def text_column(batch: pa.RecordBatch, name: str = "text") -> pa.Array:
    """A batch's texts, in a type that holds more than 2 GB together."""
    return batch.column(batch.schema.get_field_index(name)).cast(pa.large_string())


def _binary(ids: np.ndarray, counts: np.ndarray) -> pa.Array:
    ends = np.concatenate([[0], np.cumsum(counts)]).astype(np.int64) * 4
    return pa.Array.from_buffers(pa.large_binary(), len(counts), [None, pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(ids, "<u4"))])


def encode(df: DataFrame, vocabulary: Vocabulary, text: str = "text", out: str = "ids", keep_text: bool = True) -> DataFrame:
    """Add the ids of each text as a binary column. `out` replaces a column of that name."""
    held = df.sparkSession.sparkContext.broadcast(vocabulary.plain())  # bounded: one vocabulary file
    df = df.drop(out)
    at = df.columns.index(text)
    kept = [i for i in range(len(df.columns)) if keep_text or i != at]
    schema = T.StructType([*(df.schema.fields[i] for i in kept), T.StructField(out, T.BinaryType(), False)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = Encoder(Vocabulary(*held.value))
        for batch in batches:
            for first, part in shards(batch.column(at).cast(pa.large_string())):
                for a, ids, counts in encoder.shard(part):
                    pa.default_memory_pool().release_unused()
                    rows = batch.slice(first + a, len(counts))
                    yield pa.RecordBatch.from_arrays([*(rows.column(i) for i in kept), _binary(ids, counts).cast(pa.binary())], names=schema.names)

    return df.mapInArrow(run, schema)


def decode(df: DataFrame, vocabulary: Vocabulary, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """Add the bytes that the ids stand for, as a binary column. Null ids give null; an unknown id fails."""
    held = df.sparkSession.sparkContext.broadcast(vocabulary.plain())
    df = df.drop(out)
    at = df.columns.index(ids)
    schema = T.StructType([*df.schema.fields, T.StructField(out, T.BinaryType(), True)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        token = held.value[0].__getitem__
        for batch in batches:
            for a in range(0, len(batch), DECODE_ROWS):
                rows = batch.slice(a, DECODE_ROWS)
                made = [None if (x := row.as_py()) is None else b"".join(map(token, np.frombuffer(x, "<u4").tolist())) for row in rows.column(at)]
                yield pa.RecordBatch.from_arrays([*rows.columns, pa.array(made, pa.binary())], names=schema.names)

    return df.mapInArrow(run, schema)


def n_ids(ids: str = "ids") -> Column:
    return F.expr(f"octet_length(`{ids}`) div 4")


def ids_array(ids: bytes) -> list[int]:
    """The ids as numbers."""
    return np.frombuffer(ids, "<u4").tolist()


def added_tokens(content: bytes) -> dict[str, int]:
    """The strings that a tokenizer's JSON takes for a token of their own wherever they stand."""
    return {t["content"]: t["id"] for t in json.loads(content).get("added_tokens", [])}
