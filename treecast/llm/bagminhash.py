"""Near-duplicates by weighted minwise hashing of word shingles.

A document is a multiset of shingles of five words (a shorter one has a single shingle of all its words). A signature
component is the earliest point among Poisson processes over the shingles' weights, so that two documents agree in a
component with just the probability of their weighted Jaccard similarity. Weights are discretised at 0, 1, 2, 4, 8 ...;
each interval below a weight has one process for all components together, whose points bear a component and a place in
the interval, and points beyond the weight are thinned out. Processes run on in rounds only while they are earlier than
the latest component of their document, which ends nearly all of them after one or two points.

Signatures are cut into bands. Within a bucket (equal band) every document is compared with the first one, exactly, by
multiset overlap, and linked documents meet in one class; so a group of copies costs one comparison for each of them.
Buckets whose members are not yet of one class go on: their members get a long signature of 1000 components, and
members of different classes whose signatures agree in at least `AGREE` short and `AGREE_LONG` long components are
compared, first each with the few that agree most, then, where that didn't join them, with all. At a similarity of 0.8
an agreement stays under its bound with a chance of some 1e-4; apart from this and from the bands' own chance (7e-5),
no link is lost, and nothing is capped. A pair is proposed only by the first bucket that it shares, and large buckets
are dealt out in blocks.

Defined cases: texts with the same words are one node from the start, so copies cost nothing; a text without words is
a class by itself; a null id takes part like any other and never names a class that also has an id; rows that repeat
both id and text get the same class; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.llm import common, words
from treecast.llm.bpe import shards

SHINGLE, BANDS, ROWS = 5, 24, 5
#: A pair is linked if overlap / union is at least this, as a fraction.
SIMILAR = (4, 5)
#: Components of a long signature; how many of either signature must agree for a comparison; and partners that a member
#: proposes before it proposes all.
LONG, AGREE, AGREE_LONG, NEAREST = 1000, 80, 752, 3
#: Bytes of text that are shingled in one go.
SHARD_BYTES = 3_000_000
#: Members of a block of a large bucket.
BUCKET_BLOCK = 1000
#: Members that are compared with one leader in one go; more leaders' copies are made for more of them.
MEMBERS = 64


def shingles(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[list[bytes]]]:
    """The distinct shingles of each text, ordered by text and hash: text, hash, weight; and the words."""
    own = [words.split(t) for t in texts]
    hashed, counts = words.hashes(own)
    first = np.ascontiguousarray(hashed[0])
    starts, text = words.inside(counts, SHINGLE)
    value = words.windows(first, SHINGLE)[starts] if len(starts) else np.empty(0, np.uint64)
    short = np.flatnonzero((counts > 0) & (counts < SHINGLE))
    if len(short):
        at = np.cumsum(counts) - counts
        extra = []
        with np.errstate(over="ignore"):
            for i in short.tolist():
                x = np.full(1, counts[i], np.uint64)
                for w in first[at[i] : at[i] + counts[i]]:
                    x = words.mix(x ^ w)
                extra.append(x)
        value, text = np.concatenate([value, *extra]), np.concatenate([text, short])
    order = np.argsort(value)
    order = order[np.argsort(text[order].astype(np.uint16) if len(texts) <= 65536 else text[order], kind="stable")]
    value, text = value[order], text[order]
    new = np.ones(len(value), bool)
    new[1:] = (value[1:] != value[:-1]) | (text[1:] != text[:-1])
    at = np.flatnonzero(new)
    return text[at], value[at], np.diff(np.append(at, len(value))), own


def signatures(text: np.ndarray, value: np.ndarray, weight: np.ndarray, n: int, m: int) -> np.ndarray:
    """n rows of m components: the bits of the earliest points."""
    keys, spans, lows, texts, weights = [value], [np.ones(len(value), np.int64)], [np.zeros(len(value), np.int64)], [text], [weight]
    level, more = 0, weight > 1
    with np.errstate(over="ignore"):
        while more.any():
            k = int(more.sum())
            keys.append(words.mix(value[more] ^ np.uint64(level + 1)))
            spans.append(np.full(k, 1 << level))
            lows.append(np.full(k, 1 << level))
            texts.append(text[more])
            weights.append(weight[more])
            level += 1
            more = weight > 1 << level
        key, span, low, text, weight = map(np.concatenate, (keys, spans, lows, texts, weights))
        best = np.full((n, m), np.inf)
        flat = best.reshape(-1)
        time = np.zeros(len(key))
        step = 0
        while len(key):
            step += 1
            u = words.mix(key + np.uint64(step) * np.uint64(0xA24BAED4963EE407))
            time = time - np.log(((u >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53) / (m * span)
            v = words.mix(u)
            component = ((v >> np.uint64(32)) % np.uint64(m)).astype(np.int64)
            place = low + ((v & np.uint64(0xFFFFFFFF)).astype(np.int64) * span >> 32)
            under = place < weight
            np.minimum.at(flat, (text * m + component)[under], time[under])
            go = time <= best.max(axis=1)[text]
            key, span, low, text, weight, time = key[go], span[go], low[go], text[go], weight[go], time[go]
    return best.view(np.uint64)


def _sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    import xxhash

    names = ["k_id", "k_text", "node", "bands", "signature"]
    for batch in batches:
        for at, part in shards(batch.column(2).cast(pa.large_string()), SHARD_BYTES):
            text, value, weight, own = shingles(part.to_pylist())
            some = np.unique(text)
            place = np.searchsorted(some, text)
            signed = signatures(place, value, weight, len(some), BANDS * ROWS).reshape(len(some), BANDS, ROWS)
            with np.errstate(over="ignore"):
                band = np.broadcast_to(words.mix(np.arange(BANDS, dtype=np.uint64)), (len(some), BANDS))
                for r in range(ROWS):
                    band = words.mix(band ^ signed[:, :, r])
            # 32 bits of each component do for estimates.
            short = (words.mix(signed.reshape(len(some), -1)) >> np.uint64(32)).astype("<u4")
            rows, kept = [None] * len(own), [None] * len(own)
            for i, b, own_row in zip(some.tolist(), band.view(np.int64).tolist(), short, strict=True):
                rows[i], kept[i] = b, own_row.tobytes()
            nodes = [xxhash.xxh3_128_digest(b" ".join(w)) if w else None for w in own]
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(own)), batch.column(1).slice(at, len(own)), pa.array(nodes, pa.binary()), pa.array(rows, pa.list_(pa.int64())), pa.array(kept, pa.binary())], names=names)


def _sign_long(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for at, part in shards(batch.column(1).cast(pa.large_string()), SHARD_BYTES // 3):
            text, value, weight, own = shingles(part.to_pylist())
            signed = (words.mix(signatures(text, value, weight, len(own), LONG)) >> np.uint64(32)).astype("<u4")
            yield pa.RecordBatch.from_arrays([batch.column(0).slice(at, len(own)), pa.array([x.tobytes() for x in signed], pa.binary())], names=["node", "long"])


def _verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of one leader come together, its own text first; out come the linked pairs."""
    leader = bag = None
    for whole in batches:
        for at, part in shards(whole.column(4).cast(pa.large_string()), SHARD_BYTES):
            batch = whole.slice(at, len(part))
            text, value, weight, own = shingles(part.to_pylist())
            cuts = np.searchsorted(text, np.arange(len(own) + 1))
            out = []
            for i, (lead, flag, node) in enumerate(zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True)):
                v, w = value[cuts[i] : cuts[i + 1]], weight[cuts[i] : cuts[i + 1]]
                if flag == 0:
                    leader, bag = lead, (v, w)
                elif leader == lead and linked(*bag, v, w):
                    out.append((lead, node))
            if out:
                a, b = zip(*out, strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], names=["a", "b"])
        pa.default_memory_pool().release_unused()


def linked(a: np.ndarray, n_a: np.ndarray, b: np.ndarray, n_b: np.ndarray) -> bool:
    """Whether two multisets (sorted distinct values, counts) are similar enough."""
    at = np.minimum(np.searchsorted(a, b), len(a) - 1)
    same = a[at] == b
    both = int(np.minimum(n_a[at[same]], n_b[same]).sum())
    return both * SIMILAR[1] >= (int(n_a.sum()) + int(n_b.sum()) - both) * SIMILAR[0]


def components(edges: DataFrame) -> DataFrame:
    """node and comp (the least node of its component) for all ends of edges (a, b) but the least ones, by alternating
    stars. A round deals the edges out twice, by either end, and is the last if it has moved none."""
    now, moved = edges, True
    while moved:
        # Nodes above u go to the least neighbour of u, or to u itself.
        ends = F.explode(F.array(F.struct(F.col("a").alias("u"), F.col("b").alias("v")), F.struct(F.col("b").alias("u"), F.col("a").alias("v"))))
        both = now.select(ends.alias("e")).select("e.*").repartition("u").distinct()
        least = both.withColumn("m", F.least("u", F.min("v").over(Window.partitionBy("u"))))
        large = least.filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"), F.expr("m < u").alias("moved"))
        # Nodes below u, and u, go to the least of them.
        down = large.repartition("u").groupBy("u", "v").agg(F.max("moved").alias("moved")).withColumn("m", F.min("v").over(Window.partitionBy("u")))
        small = down.select(F.expr("IF(v = m, u, v)").alias("a"), F.col("m").alias("b"), F.expr("moved OR v <> m").alias("moved"))
        seen = Observation()
        now = common.cut(small.observe(seen, F.max("moved").alias("moved")).select("a", "b"), "edges")
        moved = seen.get["moved"]
        common.free(edges.sparkSession)
    return now.select(F.col("a").alias("node"), F.col("b").alias("comp"))


def compare(pairs: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """The linked ones among pairs (leader, node). nodes: node, k_id, k_text; docs: k_id, k_text, text."""
    needed = pairs.select("node").unionByName(pairs.select(F.col("leader").alias("node"))).distinct()
    texts = common.cut(docs.join(nodes.join(needed, "node", "left_semi").select("node", "k_id", "k_text"), ["k_id", "k_text"]).select("node", "text"), "texts")
    chunks = pairs.groupBy("leader").agg(F.ceil(F.count("*") / MEMBERS).alias("chunks"))
    dealt = pairs.join(chunks, "leader").select("leader", F.pmod(F.xxhash64("node"), F.col("chunks")).cast("int").alias("chunk"), "node")
    members = dealt.select("leader", "chunk", F.lit(1).alias("flag"), "node")
    leaders = chunks.select("leader", F.expr("explode(sequence(0, int(chunks) - 1))").alias("chunk"), F.lit(0).alias("flag"), F.col("leader").alias("node"))
    rows = members.unionByName(leaders).join(texts, "node").select("leader", "chunk", "flag", "node", "text").repartition("leader", "chunk").sortWithinPartitions("leader", "chunk", "flag")
    return rows.mapInArrow(_verify, "a binary, b binary")


def _propose(nearest: int | None):
    """Pairs of a block of a bucket whose classes differ and whose signatures agree enough: for each member outside the
    bucket's main class the `nearest` of the block's own members that agree most, or all. Only the first band that a
    pair shares proposes it."""

    def run(table: pa.Table) -> pa.Table:
        nodes, own, comps = table["node"].to_pylist(), table["band_no"][0].as_py(), table["comp"].to_pylist()
        main, home = table["main"].to_numpy(zero_copy_only=False).astype(bool), table["home"].to_numpy() == table["block"][0].as_py()
        signs = np.frombuffer(b"".join(table["signature"].to_pylist()), "<u4").reshape(len(nodes), BANDS * ROWS)
        longs = np.frombuffer(b"".join(table["long"].to_pylist()), "<u4").reshape(len(nodes), LONG)
        of = {c: i for i, c in enumerate(dict.fromkeys(comps))}
        comp = np.array([of[c] for c in comps])
        rank = np.empty(len(nodes), np.int64)
        rank[sorted(range(len(nodes)), key=nodes.__getitem__)] = np.arange(len(nodes))
        out = []
        for i in np.flatnonzero(~main).tolist():
            # Two members outside the main class meet in the home block of either; the one of the larger counts.
            others = np.flatnonzero(home & (comp != comp[i]) & (main | (rank > rank[i])))
            if not len(others):
                continue
            same = signs[others] == signs[i]
            held = same.sum(axis=1)
            fine = np.flatnonzero(held >= AGREE)
            if len(fine):
                fine = fine[same[fine].reshape(len(fine), BANDS, ROWS).all(axis=2).argmax(axis=1) == own]
            if len(fine):
                held = (longs[others[fine]] == longs[i]).sum(axis=1)
                fine, held = fine[held >= AGREE_LONG], held[held >= AGREE_LONG]
            if nearest is not None and len(fine) > nearest:
                fine = fine[np.argsort(-held, kind="stable")[:nearest]]
            out += [(min(nodes[i], nodes[j]), max(nodes[i], nodes[j])) for j in others[fine].tolist()]
        a, b = zip(*out, strict=True) if out else ((), ())
        return pa.table({"leader": pa.array(a, pa.binary()), "node": pa.array(b, pa.binary())})

    return run


def _unresolved(held: DataFrame, comps: DataFrame) -> DataFrame:
    """The rows of buckets (band, band_no, node) that still hold different classes, with comp, blocks, and whether comp
    is the bucket's largest class."""
    rows = held.join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    sizes = rows.groupBy("band", "comp").agg(F.count("*").alias("n"))
    apart = sizes.groupBy("band").agg(F.max(F.struct("n", "comp")).alias("top"), F.count("*").alias("k"), F.ceil(F.sum("n") / BUCKET_BLOCK).cast("int").alias("blocks")).filter("k > 1")
    return rows.join(apart.select("band", "blocks", F.col("top.comp").alias("largest")), "band").select("band", "band_no", "node", "comp", "blocks", F.expr("comp = largest").alias("main"))


def _long_signatures(rows: DataFrame, nodes: DataFrame, docs: DataFrame) -> DataFrame:
    """node, signature and long for the nodes of some rows."""
    own = nodes.join(rows.select("node").distinct(), "node", "left_semi").select("node", "k_id", "k_text", "signature")
    # Rows repeated with the same id and text give a node more than once; they are all the same.
    longs = docs.join(own.drop("signature"), ["k_id", "k_text"]).select("node", "text").mapInArrow(_sign_long, "node binary, long binary").groupBy("node").agg(F.first("long").alias("long"))
    return common.cut(own.select("node", "signature").join(longs, "node"), "longs")


def _proposed(rows: DataFrame, signs: DataFrame, nearest: int | None) -> DataFrame:
    """Pairs to compare in unresolved buckets. Members of a bucket's largest class go to their home block alone; only
    the others, each of which must meet all that are not of its class, go to every block."""
    rows = rows.withColumn("home", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int")).withColumn("block", F.expr("explode(IF(main, array(home), sequence(0, blocks - 1)))"))
    return rows.join(signs, "node").groupBy("band", "block").applyInArrow(_propose(nearest), "leader binary, node binary").distinct()


def classes(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """k_id, k_text (see common.doc_key; rows as in df), and rep: the first (k_id, k_text) of the row's class."""
    docs = df.select(*common.doc_key(id_col, text_col), F.col(text_col).alias("text"))
    spark = df.sparkSession
    path = common.scratch(spark, "signatures")
    docs.mapInArrow(_sign, "k_id long, k_text long, node binary, bands array<long>, signature binary").write.parquet(path)
    signed = spark.read.schema("k_id long, k_text long, node binary, bands array<long>, signature binary").parquet(path)
    known = signed.filter("node IS NOT NULL").groupBy("node").agg(F.min(F.struct("k_id", "k_text")).alias("k"), F.first("bands").alias("bands"), F.first("signature").alias("signature"))
    nodes = common.cut(known.select("node", "k.k_id", "k.k_text", "bands", "signature"), "nodes")
    # The nodes hold each signature now, so the rows keep their node alone.
    signed = common.cut(signed.select("k_id", "k_text", "node"), "keys")
    common.remove(spark, path)
    common.free(spark)
    rows = nodes.select("node", F.posexplode("bands").alias("band_no", "band"))
    first = rows.groupBy("band").agg(F.min("node").alias("leader"), F.count("*").alias("n")).filter("n > 1").drop("n")
    held = common.cut(rows.join(first, "band"), "buckets")
    comps = signs = None
    for nearest in (0, NEAREST, None):
        if nearest == 0:
            pairs = held.filter("node > leader").select("leader", "node").distinct()
        else:
            rows = common.cut(_unresolved(held, comps), "unresolved")
            signs = _long_signatures(rows, nodes, docs) if signs is None else signs
            pairs = _proposed(rows, signs, nearest)
        pairs = common.cut(pairs, "pairs")
        common.free(spark)
        if pairs.isEmpty():
            break
        found = compare(pairs, nodes, docs)
        # What is known already goes in as stars, which settle at once.
        known = None if comps is None else comps.select(F.col("node").alias("a"), F.col("comp").alias("b"))
        comps = components(found if known is None else found.unionByName(known))
        common.free(spark)
    if comps is None:
        rep = nodes.select("node", F.struct("k_id", "k_text").alias("rep"))
    else:
        own = nodes.select("node", "k_id", "k_text").join(comps, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
        least = own.groupBy("comp").agg(F.min(F.struct("k_id", "k_text")).alias("rep"))
        rep = own.select("node", "comp").join(least, "comp").select("node", "rep")
    return signed.select("k_id", "k_text", "node").join(rep, "node", "left").select("k_id", "k_text", F.coalesce("rep", F.struct("k_id", "k_text")).alias("rep"))


def keep_first(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each class, with all its columns: the one with the least id; of equal rows, any."""
    found = classes(df, id_col, text_col).filter("rep.k_id = k_id AND rep.k_text = k_text").select("k_id", "k_text").distinct()
    keyed = df.select(F.struct("*").alias("row"), *common.doc_key(id_col, text_col))
    return keyed.join(found, ["k_id", "k_text"], "left_semi").dropDuplicates(["k_id", "k_text"]).select("row.*")
