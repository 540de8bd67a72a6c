"""The thin queries over the given tables, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treecast.llm import bagminhash, bpe, common, lines, mtree, packing, pii, rules, shards, substrings, urls

MULTI_RANKS, PLAIN_JSON = "byte_bpe_multi_50k.tiktoken", "byte_bpe_50k.json"


def read_file(name: str) -> bytes:
    from treecast import _tokenizer_assets

    with open(_tokenizer_assets.path(name), "rb") as f:
        return f.read()


def pattern() -> str:
    from treecast import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def op1_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Byte-level BPE: ids of every whole text, and back."""
    vocabulary = bpe.Vocabulary.from_ranks(read_file(MULTI_RANKS), pattern())
    coded = bpe.encode(common.table(spark, sf_dir, "documents").select("doc_id", "text"), vocabulary, keep_text=False)
    return bpe.decode(coded, vocabulary).select("doc_id", bpe.n_ids().alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality rules: the measures, the base verdict and that of policy 2."""
    rows = rules.ledger(common.table(spark, sf_dir, "documents").select("doc_id", "text"), keep_text=False)
    failed = ~rules.passes(1)
    return rows.select("doc_id", *rules.MEASURES[:5], failed.alias("base_failed"), (~failed & rules.passes(2)).alias("kept"), "failures")


OP4_SQL = """
WITH d AS (SELECT doc_id, row_number() OVER () AS r, coalesce(text, '') AS text FROM documents),
w AS (SELECT r, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS words FROM d),
p AS (SELECT r, words, unnest(range(1, len(words) - 6)) AS s FROM w WHERE len(words) >= 8),
g AS (SELECT r, s, count(*) OVER (PARTITION BY r, array_to_string(words[s:s+7], ' ')) AS n FROM p),
c AS (SELECT r, count(DISTINCT k) AS n_repeat FROM (SELECT r, unnest(range(s, s + 8)) AS k FROM g WHERE n >= 2) GROUP BY r),
m AS (SELECT d.doc_id, d.r, len(words)::BIGINT AS n_words, coalesce(list_sum([length(x) for x in words]), 0)::BIGINT AS word_chars,
  length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
  [x for x in string_split(text, chr(10)) if regexp_matches(x, '[^\\x20\\x09-\\x0D]')] AS lines,
  len(list_distinct(words))::BIGINT AS n_distinct, coalesce(n_repeat, 0)::BIGINT AS n_repeat_words,
  length(regexp_replace(text, '[^A-Z]', '', 'g')) AS n_upper, length(regexp_replace(text, '[^a-z]', '', 'g')) AS n_lower
  FROM d JOIN w USING (r) LEFT JOIN c USING (r)),
x AS (SELECT *, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, len(lines)::BIGINT AS n_lines FROM m),
f AS (SELECT *, (CASE WHEN n_words < 20 THEN 1 ELSE 0 END + CASE WHEN 100 * n_repeat_words > 30 * n_words THEN 2 ELSE 0 END
  + CASE WHEN 10 * n_symbols > n_words THEN 4 ELSE 0 END + CASE WHEN 100 * n_dup_lines > 40 * n_lines THEN 8 ELSE 0 END
  + CASE WHEN n_upper >= 20 AND n_upper > n_lower THEN 16 ELSE 0 END
  + CASE WHEN word_chars < 2 * n_words OR word_chars > 20 * n_words THEN 32 ELSE 0 END
  + CASE WHEN n_words >= 50 AND 100 * n_distinct < 15 * n_words THEN 64 ELSE 0 END)::BIGINT AS failures FROM x)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (failures & 3) <> 0 AS base_failed, failures = 0 AS kept, failures FROM f
"""


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best-fit packing: pieces of all documents in sequences of at most 1024 tokens."""
    content = read_file(PLAIN_JSON)
    docs = common.table(spark, sf_dir, "documents").select("doc_id", "text")
    return packing.pack_documents(docs, bpe.Vocabulary.from_json(content, pattern()), special=bpe.added_tokens(content))


def op2_near(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-duplicates: the class of every document, named by its least doc_id."""
    found = bagminhash.classes(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
    no_id = F.lit(common.NO_ID)
    return found.select(F.nullif("k_id", no_id).alias("doc_id"), F.nullif("rep.k_id", no_id).alias("class_id"))


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Substring dedup: every document without the windows of 35 words that start elsewhere too."""
    rows = substrings.remove_repeats(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
    return rows.select("row.doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


OP9_SQL = """
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
w AS (SELECT r, s, hash(array_to_string(words[s:s+34], ' ')) AS a, md5(array_to_string(words[s:s+34], ' ')) AS b
  FROM (SELECT r, words, unnest(range(1, len(words) - 33)) AS s FROM d WHERE len(words) >= 35)),
g AS (SELECT a, b FROM w GROUP BY a, b HAVING count(*) > 1),
c AS (SELECT r, list(DISTINCT k) AS gone FROM (SELECT r, unnest(range(s, s + 35)) AS k FROM w SEMI JOIN g USING (a, b)) GROUP BY r),
x AS (SELECT doc_id, words, [words[i] FOR i IN list_filter(range(1, len(words) + 1), lambda i: NOT list_contains(gone, i))] AS kept FROM d JOIN c USING (r)
  UNION ALL SELECT doc_id, words, words FROM d ANTI JOIN c USING (r))
SELECT doc_id, len(words)::BIGINT AS n_words, (len(words) - len(kept))::BIGINT AS n_removed, sha256(array_to_string(kept, ' ')) AS kept_sha256 FROM x
"""


def op7_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line dedup: every document without later copies of runs of two lines or more, and of long lines alone."""
    rows = lines.remove_runs(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
    return rows.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


OP7_SQL = """
WITH d AS (SELECT row_number() OVER (ORDER BY doc_id, text) AS r, doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
l AS (SELECT r, doc_id, lines, list_filter(range(1, len(lines) + 1), lambda i: regexp_matches(lines[i], '[^\\x20\\x09-\\x0D]')) AS idx FROM d),
w AS (SELECT r, s, lines[idx[s]] AS a, lines[idx[s + 1]] AS b FROM (SELECT r, lines, idx, unnest(range(1, len(idx))) AS s FROM l)),
o AS (SELECT r, s, lines[idx[s]] AS a FROM (SELECT r, lines, idx, unnest(range(1, len(idx) + 1)) AS s FROM l) WHERE length(lines[idx[s]]) >= 200),
c AS (SELECT r, s, 1 AS more FROM (SELECT r, s, row_number() OVER (PARTITION BY a, b ORDER BY r, s) AS k FROM w) WHERE k > 1
  UNION ALL SELECT r, s, 0 FROM (SELECT r, s, row_number() OVER (PARTITION BY a ORDER BY r, s) AS k FROM o) WHERE k > 1),
g AS (SELECT r, list(DISTINCT p) AS gone FROM (SELECT r, unnest(CASE WHEN more = 1 THEN [s, s + 1] ELSE [s] END) AS p FROM c) GROUP BY r),
x AS (SELECT doc_id, lines, idx, coalesce(list_transform(gone, lambda p: idx[p]), []) AS gone FROM l LEFT JOIN g USING (r))
SELECT doc_id, len(idx)::BIGINT AS n_lines, len(gone)::BIGINT AS n_removed,
  sha256(array_to_string([lines[i] FOR i IN list_filter(range(1, len(lines) + 1), lambda i: NOT list_contains(gone, i))], chr(10))) AS kept_sha256 FROM x
"""


def op3_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """URL filter: rules, and a language-model ratio for the rest."""
    return urls.judge(common.table(spark, sf_dir, "pages").select("page_id", "url")).select("page_id", "host", "path", "rule", "verdict")


def _url_sql() -> str:
    top, kinds = urls.DEPTH + 1, ("accepted", "rejected")
    levels = []
    for size in range(1, top + 1):
        counts = f"SELECT right(gram, {size}) AS back, left(right(gram, {size}), {size - 1}) AS context, sum(accepted) AS accepted, sum(rejected) AS rejected FROM t GROUP BY ALL"
        prior = ", ".join(f"{urls.UNIFORM!r}::DOUBLE AS q_{k}" if size == 1 else f"l{size - 1}.p_{k} AS q_{k}" for k in kinds)
        source = "c" if size == 1 else f"c JOIN l{size - 1} ON l{size - 1}.back = right(c.back, {size - 1})"
        sums = ", ".join(f"sum({k}) OVER w AS n_{k}, count(CASE WHEN {k} > 0 THEN 1 END) OVER w AS t_{k}" for k in kinds)
        gains = ", ".join(f"sum(CASE WHEN {k} > 0 THEN {k} * ln({k}::DOUBLE / (n_{k} * q_{k})) ELSE 0.0 END) OVER w AS g_{k}" for k in kinds)
        chances = ", ".join(f"CASE WHEN n_{k} > 0 AND ({size == 1} OR g_{k} > 0.5::DOUBLE * t_{k} * ln(CASE WHEN n_{k} > 0 THEN n_{k} ELSE 1 END)) THEN ({k} + t_{k} * q_{k}) / (n_{k} + t_{k})::DOUBLE ELSE q_{k} END AS p_{k}" for k in kinds)
        levels.append(f"""l{size} AS MATERIALIZED (WITH c AS ({counts}), a AS (SELECT c.*, {prior} FROM {source}), b AS (SELECT *, {sums} FROM a WINDOW w AS (PARTITION BY context)),
  d AS (SELECT *, {gains} FROM b WINDOW w AS (PARTITION BY context)) SELECT back, {chances} FROM d)""")
    return f"""
WITH u AS (SELECT row_number() OVER () AS r, page_id, url, coalesce(CASE WHEN strpos(url, '://') > 0 THEN url[strpos(url, '://') + 3:] ELSE '' END, '') AS rest FROM pages),
h AS (SELECT *, translate(regexp_extract(rest, '^[^/?#]*', 0), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
v AS (SELECT *, CASE WHEN ('.' || host) LIKE '%.example.org' AND starts_with(path, '/en/1') THEN 'example.org/en/1'
  WHEN ('.' || host) LIKE '%.example.org' AND starts_with(path, '/es/') THEN 'example.org/es/'
  WHEN ('.' || host) LIKE '%.com' AND starts_with(path, '/fr/') THEN 'com/fr/' WHEN ('.' || host) LIKE '%.com' AND starts_with(path, '/de/') THEN 'com/de/'
  WHEN ('.' || host) LIKE '%.org' AND starts_with(path, '/') THEN 'org/' END AS rule FROM h),
p AS MATERIALIZED (SELECT *, CASE WHEN rule IN ('org/', 'com/fr/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block' END AS ruled, md5(coalesce(url, ''))[1:1] IN ('0', '1', '2', '3') AS held_out,
  '{"^" * urls.DEPTH}' || regexp_replace(host || path, '[0-9]', '0', 'g') || '$' AS symbols FROM v),
e AS MATERIALIZED (SELECT r, ruled, held_out, symbols[i:i + {urls.DEPTH}] AS gram FROM (SELECT *, unnest(range(1, length(symbols) - {urls.DEPTH - 1})) AS i FROM p)),
t AS MATERIALIZED (SELECT gram, sum(CASE WHEN NOT held_out AND ruled = 'allow' THEN 1 ELSE 0 END)::BIGINT AS accepted, sum(CASE WHEN NOT held_out AND ruled = 'block' THEN 1 ELSE 0 END)::BIGINT AS rejected FROM e GROUP BY gram),
{", ".join(levels)},
m AS (SELECT back AS gram, round(1e6 * (ln(p_accepted) - ln(p_rejected)))::BIGINT AS ratio FROM l{top}),
s AS MATERIALIZED (SELECT r, floor(sum(ratio)::DOUBLE / count(*)) AS score FROM e JOIN m USING (gram) GROUP BY r),
f AS (SELECT floor(score / 1000) AS step, count(*) FILTER (ruled = 'allow') AS allow, count(*) FILTER (ruled = 'block') AS block FROM p JOIN s USING (r) WHERE held_out AND ruled IS NOT NULL GROUP BY step),
o AS (SELECT step, sum(allow) OVER () AS a, sum(block) OVER () AS b, sum(allow) OVER (ORDER BY step) - allow AS lost, sum(block) OVER (ORDER BY step) - block AS stopped FROM f),
k AS (SELECT coalesce((SELECT 1000 * step FROM o WHERE a > 0 AND b > 0 ORDER BY lost * b + (b - stopped) * a, step LIMIT 1), 0) AS threshold)
SELECT page_id, host, path, rule, coalesce(ruled, CASE WHEN score >= (SELECT threshold FROM k) THEN 'allow' ELSE 'block' END) AS verdict FROM p JOIN s USING (r)
"""


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data: base matches, and what their contexts lead to."""
    rows = pii.find(common.table(spark, sf_dir, "documents").select("doc_id", "text"))
    counts = [F.expr(f"cast(size(filter(base, s -> s.kind = {k})) AS bigint)").alias(f"n_{kind}") for k, kind in enumerate(pii.KINDS)]
    return rows.select("doc_id", *counts, F.sha2(pii.listed("base"), 256).alias("base_sha256"), pii.listed("spans").alias("spans"))


#: Compressed bytes of a full shard, and how many arrivals the documents come in.
SHARD_TARGET, ARRIVALS = 64_000_000, 4


def op5_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sharding: the documents arrive in several batches of small shards; after each, runs of similar size are merged.
    Each row has its place in the last version."""
    store = shards.Store(spark, common.scratch(spark, "shards"), SHARD_TARGET)
    docs = common.table(spark, sf_dir, "documents")
    for k in range(ARRIVALS):
        store.append(docs.filter(F.pmod(F.xxhash64("doc_id"), F.lit(ARRIVALS)) == k))
        store.compact()
        store.vacuum()
    names = [(s["name"], i) for i, s in enumerate(store.manifest()["shards"])]
    numbers = spark.createDataFrame(names, "shard string, shard_id int")
    rows = store.read(places=True).select("doc_id", "shard", "position", F.sha2(F.coalesce("text", F.lit("")), 256).alias("text_sha256"))
    return rows.join(numbers, "shard", "left").select("doc_id", "shard_id", "position", F.lit(len(names)).alias("n_shards"), "text_sha256")


def op10_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact top-k search: the 20 highest inner products for every row whose vec_id is divisible by 20."""
    rows = mtree.whole_numbers(common.table(spark, sf_dir, "embeddings").select("vec_id", "embedding"))
    return mtree.top_k(rows, rows.filter("id % 20 = 0"), 20)


OP10_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS vec FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.vec::DOUBLE[], c.vec::DOUBLE[])::BIGINT AS score FROM v q JOIN v c ON c.vec_id <> q.vec_id WHERE q.vec_id % 20 = 0),
r AS (SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INT AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20
"""


QUERIES = {
    "op1_bpe": op1_bpe,
    "op2_near": op2_near,
    "op3_urls": op3_urls,
    "op4_quality": op4_quality,
    "op5_shards": op5_shards,
    "op6_pii": op6_pii,
    "op7_lines": op7_lines,
    "op8_packing": op8_packing,
    "op9_substrings": op9_substrings,
    "op10_topk": op10_topk,
}
SQL = {"op3_urls": _url_sql(), "op4_quality": OP4_SQL, "op7_lines": OP7_SQL, "op9_substrings": OP9_SQL, "op10_topk": OP10_SQL}
