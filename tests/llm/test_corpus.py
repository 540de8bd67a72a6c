"""The corpus operators against brute force, and their defined cases: nulls, empty texts, repeated rows, empty tables,
columns with clashing names."""

import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

P = pytest.importorskip("treecast._tokenizer_assets")
import corpus_pipeline  # noqa: E402
from treecast.llm import bagminhash, bpe, common, entry, lines, mtree, packing, pii, rules, shards, substrings, urls  # noqa: E402

RNG = random.Random(4)
WORDS = [f"w{i}" for i in range(300)]
TEXT = " ".join(RNG.choice(WORDS) for _ in range(80))


def docs(spark, texts):
    rows = [(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")


def words(text):
    return (text or "").encode().split()


def test_bpe_round_trip_and_library(spark):
    tiktoken, tokenizers = pytest.importorskip("tiktoken"), pytest.importorskip("tokenizers")
    import base64

    parts = ["a", "aa", " ", "  ", "\n", "é", "漢", "'s", "1", "the", " ", "🎉", "aba", "\x1c"]
    texts = [None, "", "a" * 3000, " " * 500, *("".join(RNG.choice(parts) for _ in range(RNG.randint(0, 30))) for _ in range(300))]
    content = entry.read_file(entry.MULTI_RANKS)
    vocabulary = bpe.Vocabulary.from_ranks(content, P.PATTERN)
    library = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks={base64.b64decode(a): int(b) for a, b in map(bytes.split, content.splitlines())}, special_tokens={})
    rows = bpe.decode(bpe.encode(docs(spark, texts), vocabulary), vocabulary).collect()
    assert len(rows) == len(texts)
    for r in rows:
        assert bpe.ids_array(r["ids"]) == library.encode_ordinary(r["text"] or "") and bytes(r["decoded"]) == (r["text"] or "").encode()
    plain = entry.read_file(entry.PLAIN_JSON)
    theirs = tokenizers.Tokenizer.from_file(P.path(entry.PLAIN_JSON))
    encoder = bpe.Encoder(bpe.Vocabulary.from_json(plain, P.PATTERN), bpe.added_tokens(plain))
    import pyarrow as pa

    known = [t or "" for t in texts] + ["x <|endoftext|> y"]
    got = [ids.tolist() for a, flat, n in encoder.shard(pa.array(known)) for ids in np.split(flat, np.cumsum(n)[:-1])]
    assert got == [e.ids for e in theirs.encode_batch(known, add_special_tokens=False)]


def test_near_duplicates_equal_brute_force(spark):
    texts = [None, "", "one two", "one two", TEXT, TEXT]
    for _ in range(60):
        w = TEXT.split()
        for _ in range(RNG.randint(0, 4)):
            w[RNG.randrange(len(w))] = RNG.choice(WORDS)
        texts.append(" ".join(w))
    texts += [" ".join(RNG.choice(WORDS) for _ in range(60)) for _ in range(20)]
    bags = [Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w := words(t)) >= 5 else Counter([tuple(w)] if w else []) for t in texts]
    top = list(range(len(texts)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for i, a in enumerate(bags):
        for j in range(i):
            both = sum((a & bags[j]).values())
            if both and 5 * both >= 4 * (sum(a.values()) + sum(bags[j].values()) - both):
                x, y = find(i), find(j)
                top[max(x, y)] = min(x, y)
    got = {r.k_id: r.rep.k_id for r in bagminhash.classes(docs(spark, texts)).collect()}
    assert got == {i: find(i) for i in range(len(texts))}
    assert {r.doc_id for r in bagminhash.keep_first(docs(spark, texts)).collect()} == {find(i) for i in range(len(texts))}


def test_signatures_estimate_weighted_jaccard():
    a, b = "x y z " * 30 + TEXT, "x y z " * 20 + TEXT
    text, value, weight, _ = bagminhash.shingles([a, b])
    s = bagminhash.signatures(text, value, weight, 2, 2000)
    bag = [dict(zip(value[text == i].tolist(), weight[text == i].tolist())) for i in (0, 1)]
    both = sum(min(n, bag[1].get(k, 0)) for k, n in bag[0].items())
    true = both / (sum(bag[0].values()) + sum(bag[1].values()) - both)
    assert abs((s[0] == s[1]).mean() - true) < 0.05


def test_rules_and_ablation(spark):
    texts = [None, "", "a b c", "### $$$ " * 40, "SHOUT LOUD " * 15, TEXT, "same line here\n" * 10]
    rows = rules.ledger(docs(spark, texts)).collect()
    for r in rows:
        w = words(r["text"])
        grams = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        covered = {k for i in range(len(w) - 7) if grams[tuple(w[i : i + 8])] > 1 for k in range(i, i + 8)}
        own = [x for x in (r["text"] or "").split("\n") if x.strip()]
        assert (r["n_words"], r["n_repeat_words"], r["n_dup_lines"]) == (len(w), len(covered), len(own) - len(set(own)))
        assert r["n_symbols"] == sum(c in "#*$%&|<>" for c in r["text"] or "")
    held = rules.ledger(docs(spark, texts))
    assert [r["doc_id"] for r in held.filter(rules.passes(2)).collect()] == [5]
    table = {r["rule"]: r for r in rules.ablation(held, 2).collect()}
    assert table["too_few_words"]["n_fail"] == 3


def _spans(text):
    def luhn(d):
        return sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(reversed(d))) % 10 == 0

    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    out += [("card", *m.span()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text) if 16 <= len(d := re.sub("[^0-9]", "", m[0])) <= 19 and luhn(d)]
    return out + [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]


def test_personal_data(spark):
    parts = list("aZ9.@ -+()%_\n") + ["42", "256", "4111111111111111", "a@b.c", "+1 (269) 555-3296", "10.0.0.1", "é", "🎉", "0255"]
    texts = [None, "", "a" * 50000, *("".join(RNG.choice(parts) for _ in range(RNG.randint(0, 25))) for _ in range(500))]
    rows = docs(spark, texts).select("text", F.coalesce("text", F.lit("")).alias("t")).select("text", pii.base_spans("t").alias("b")).collect()
    assert all([(pii.KINDS[s.kind], s.start, s.end) for s in r["b"]] == _spans(r["text"] or "") for r in rows)
    told = [f"number {i} please call me {'abcdefgh'[i % 8]}{i}@mail.example.com today" for i in range(20)] + ["please call me 0171-123456 now", "nothing here"]
    found = pii.find(docs(spark, told)).orderBy("doc_id").select(pii.masked().alias("m"), "spans").collect()
    assert "0171" not in found[20]["m"] and found[21]["m"] == "nothing here" and "@" not in found[0]["m"]


def test_personal_data_scores_every_supported_pattern(spark):
    common_ones = [f"common{i} user{i}x{j}@mail.example.com common{i} nothing common{i} nothing" for i in range(300) for j in range(6)]
    told = ["\n".join(common_ones), *(f"rare zz{i}@mail.example.com" for i in range(5)), "rare unseen7@localhost now"]
    assert pii.find(docs(spark, told)).filter("doc_id = 6").select(pii.masked().alias("m")).first()["m"] == "rare <EMAIL> now"


def test_personal_data_scores_patterns_and_places_from_each_other(spark):
    # "at" leads to an identifier at 12 of 17 places at first; two more become known by "reach at", which has 10 of 12.
    told = [f"mail at s{i}@mail.example.com" for i in range(2)] + [f"reach at r{i}@mail.example.com" for i in range(10)] + ["reach at u1@localhost", "reach at u2@localhost"]
    told += [f"q{i} at nothing" for i in range(2)] + ["w at unseen9@localhost now"]
    # "to" stands before two kinds alike.
    told += [f"a{i} to t{i}@mail.example.com" for i in range(6)] + [f"b{i} to +1 269 555 32{i}0" for i in range(6)] + ["c to unseen8@localhost now"]
    scores = pii.bootstrap(docs(spark, told).select("text"))
    assert (0, "reach at") in scores and (0, "at") in scores and (0, "to") in scores and (3, "to") in scores
    found = {r["m"] for r in pii.find(docs(spark, told)).select(pii.masked().alias("m")).collect()}
    assert {"w at <EMAIL> now", "c to <EMAIL> now"} <= found


def test_personal_data_finds_shapes_of_the_seeds(spark):
    numbers = ["(269) 555-3296", "269 555 3296", "0171 1234567", "4111 1111 1111 1112", "0171-123456", "555-3296"]
    mails, addresses = ["x" * 90 + "@localhost", "a@b"], ["2001:db8::1", "::1"]
    told = [f"please call me +1 269 555 3{i}96 now" for i in range(100, 150)] + [f"card number 41111111111111{d} now" for d in ("11", "29", "37", "45", "52", "60", "78", "86", "94")]
    told += [f"write to s{i}@mail.example.com now" for i in range(50)] + [f"host is 10.0.0.{i} now" for i in range(50)]
    hidden = [("call me", "PHONE", n) for n in numbers] + [("card number", "CARD", numbers[3])] + [("write to", "EMAIL", m) for m in mails] + [("host is", "IP", x) for x in addresses]
    told += [f"please {before} {what} now, {n}" for n, (before, _, what) in enumerate(hidden)] + ["please call me on 2 days"]
    told += [f"ask to +1 269 555 3{i}96 now" for i in range(100, 150)] + [f"ask to t{i}@mail.example.com now" for i in range(50)] + ["ask to 0171-123456 or", "ask to u7@localhost or"]
    masked = {r["m"] for r in pii.find(docs(spark, told)).select(pii.masked().alias("m")).collect()}
    assert {f"please {before} <{kind}> now, {n}" for n, (before, kind, _) in enumerate(hidden)} | {"please call me on 2 days", "ask to <PHONE> or", "ask to <EMAIL> or"} <= masked


def test_lines(spark):
    texts = [None, "", "a b\nc d\ne f", "x\na b\nc d\ny", "a b\nz", "q\nq\nq"]
    rows = {r["doc_id"]: (r["text"], r["n_removed"]) for r in lines.remove_runs(docs(spark, texts)).collect()}
    assert rows == {0: (None, 0), 1: ("", 0), 2: ("a b\nc d\ne f", 0), 3: ("x\ny", 2), 4: ("a b\nz", 0), 5: ("q", 2)}


def test_pipeline_removes_single_lines(spark):
    texts = [f"a\n{TEXT}\nb", f"c\n{TEXT}\nd", TEXT, None, ""]
    out = corpus_pipeline.line_dedup(spark, docs(spark, texts), "").collect()
    assert {r["doc_id"]: r["text"] for r in out} == {0: texts[0], 1: "c\nd", 3: None, 4: ""}


def test_packing(spark):
    sizes = [RNG.randint(1, 1023) for _ in range(2000)]
    counts = np.bincount(sizes, minlength=1024)
    bins = packing.complete_bins(counts)
    assert sorted(x for b in bins for x in b) == sorted(sizes) and all(sum(b) <= 1024 for b in bins)
    assert packing.lower_bound(counts, 1024) <= len(bins) <= len(packing.best_fit(counts, 1024))
    content = entry.read_file(entry.PLAIN_JSON)
    packed = packing.pack_documents(docs(spark, [None, "", "word " * 3000, TEXT]), bpe.Vocabulary.from_json(content, P.PATTERN)).collect()
    by = {}
    for r in packed:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    assert all(sum(n for _, n in sorted(v)) <= 1024 and [o for o, _ in sorted(v)] == [sum(n for _, n in sorted(v)[:i]) for i in range(len(v))] for v in by.values())
    assert {r["doc_id"] for r in packed} == {0, 1, 2, 3}


def test_substrings(spark):
    shared = " ".join(RNG.choice(WORDS) for _ in range(60))
    texts = [None, "", "a b", TEXT, TEXT, f"pre one {shared} post", f"{shared} tail", f"{TEXT[:60]} mid {shared[:100]}", "r " * 40]
    starts = Counter(tuple(w[i : i + 35]) for t in texts for w in [words(t)] for i in range(len(w) - 34))
    rows = substrings.remove_repeats(docs(spark, texts)).select("row.doc_id", "n_removed", "kept").collect()
    for r in rows:
        w = words(texts[r["doc_id"]])
        gone = {k for i in range(len(w) - 34) if starts[tuple(w[i : i + 35])] > 1 for k in range(i, i + 35)}
        assert r["n_removed"] == len(gone) and r["kept"].encode() == b" ".join(x for k, x in enumerate(w) if k not in gone)


def test_top_k(spark):
    rng = np.random.default_rng(1)
    x = np.round(rng.normal(size=(400, 8)), 2)
    rows = [(i, [float(v) for v in x[i % 380]]) for i in range(400)] + [(401, None), (402, [None] * 8), (403, [float("nan")] * 8)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    whole = mtree.whole_numbers(df)
    got = {}
    for r in mtree.top_k(whole, whole.filter("id % 20 = 0"), 5).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    v = {i: np.floor(64 * np.array(e)).astype(int) for i, e in rows[:400]}
    for q in range(0, 400, 20):
        best = sorted(((-int(v[q] @ v[c]), c) for c in v if c != q))[:5]
        assert sorted(got[q]) == [(k, c, -s) for k, (s, c) in enumerate(best, 1)]
    assert mtree.top_k(whole.filter("false"), whole.filter("false"), 5).count() == 0


def test_store(spark, tmp_path):
    store = shards.Store(spark, str(tmp_path / "store"), target=20_000, fan_in=2)
    for k in range(4):
        store.append(docs(spark, [f"{TEXT} {k} {i}" for i in range(20)]).repartition(2))
    before = sorted(r["text"] for r in store.read().collect())
    n = len(store.manifest()["shards"])
    store.compact(True)
    assert len(store.manifest()["shards"]) < n and store.vacuum() > 0
    assert sorted(r["text"] for r in store.read(places=True).collect()) == before
    was = store.manifest()
    store._commit(was, store._live(was), store.read().schema, "first")
    with pytest.raises(RuntimeError):
        store._commit(was, store._live(was), store.read().schema, "second")


def test_urls(spark):
    rows = [(i, f"http://a{i}.example.{'org' if i % 2 else 'com'}/{'fr' if i % 3 else 'de'}/{i}") for i in range(60)] + [(61, None), (62, "nothing"), (63, "http://q.net/fr/1"), (63, "http://q.net/fr/1")]
    got = urls.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()
    assert len(got) == len(rows)
    by = {r["page_id"]: r for r in got}
    assert by[1]["rule"] == "org/" and by[2]["rule"] == "com/fr/" and by[0]["verdict"] == "block" and by[61]["host"] == ""


def test_pipeline_keeps_columns_and_clean_documents(spark):
    fresh = [" ".join(RNG.choice(WORDS) for _ in range(60)) for _ in range(5)]
    df = docs(spark, [*fresh, fresh[0], None, "", "mail a@b.cc " + fresh[1][:200] + " z" * 3]).withColumn("failures", F.lit("mine")).withColumn("starts", F.lit(1))
    out = df
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = common.cut(stage(spark, out, ""), name)
        assert out.columns == df.columns
    kept = {r["doc_id"] for r in out.collect()}
    assert {0, 1, 2, 3, 4} <= kept and not {5, 6, 7} & kept
    assert corpus_pipeline.STAGES[-1][1](spark, out, "").count() >= len(kept)


def test_empty_tables(spark):
    none = docs(spark, ["x"]).filter("false")
    assert rules.ledger(none).count() == lines.remove_runs(none).count() == bagminhash.classes(none).count() == pii.find(none).count() == 0
    assert substrings.remove_repeats(none).count() == 0


def test_broadcasts_name_no_package():
    import pickle

    vocabulary = bpe.Vocabulary.from_ranks(entry.read_file(entry.MULTI_RANKS), P.PATTERN)
    assert b"treecast" not in pickle.dumps(vocabulary.plain()) and bpe.Vocabulary(*vocabulary.plain()).tokens == vocabulary.tokens


def test_vacuum_leaves_what_is_being_written(spark, tmp_path):
    store = shards.Store(spark, str(tmp_path / "store"), target=20_000, fan_in=2)
    store.append(docs(spark, ["a", None, ""]))
    store.vacuum()  # files without rows
    new = store._write(docs(spark, ["b"]))
    assert store.vacuum() == 0
    store._commit_upon(new, set(), store.read().schema, "append")
    assert sorted(map(str, (r["text"] for r in store.read().collect()))) == ["", "None", "a", "b"]


def test_writers_that_race(spark, tmp_path):
    one, two = (shards.Store(spark, str(tmp_path / "store"), target=20_000, fan_in=2) for _ in range(2))
    one.append(docs(spark, ["a"]))
    new = two._write(docs(spark, ["b"]))
    one.append(docs(spark, ["c"]))
    two._commit_upon(new, set(), two.read().schema, "append")  # on top of what came in between
    assert sorted(r["text"] for r in one.read().collect()) == ["a", "b", "c"] and one.version() == 3
    assert not two._claim(3)
    gone = {one.manifest()["shards"][0]["name"]}
    one._commit_upon([], gone, one.read().schema, "compact")
    with pytest.raises(RuntimeError):
        two._commit_upon([], gone, one.read().schema, "compact")


def test_tiers_and_empty_arrivals(spark, tmp_path):
    store = shards.Store(spark, str(tmp_path / "store"), target=1_000_000, fan_in=3)
    for k in range(7):
        store.append(docs(spark, [f"{TEXT} {k}"]).coalesce(1))
        store.append(docs(spark, ["x"]).filter("false"))
        store.compact()
    # Fewer shards than arrivals, and no tier with a group left to merge.
    assert not store.plan(store._live(store.manifest())) and 1 <= len(store.manifest()["shards"]) <= 4
    assert store.read().count() == 7


def test_long_lines_alone_are_runs(spark):
    long = "word " * 60
    texts = [f"a\n{long}\nb", f"c\n{long}\nd", f"{long}", "a\nx", f"a\n{long}"]
    rows = {r["doc_id"]: (r["text"], r["n_removed"]) for r in lines.remove_runs(docs(spark, texts)).collect()}
    assert rows == {0: (texts[0], 0), 1: ("c\nd", 1), 2: ("", 1), 3: ("a\nx", 0), 4: ("", 2)}


def test_near_duplicates_with_a_large_bucket(spark):
    """One class of many near copies, and strangers that share a band with it only by chance of their texts."""
    base = [RNG.choice(WORDS) for _ in range(100)]
    texts = []
    for _ in range(120):
        w = list(base)
        w[RNG.randrange(100)] = RNG.choice(WORDS)
        texts.append(" ".join(w))
    for _ in range(30):
        w = list(base)
        for _ in range(8):
            w[RNG.randrange(100)] = RNG.choice(WORDS)
        texts.append(" ".join(w))
    bags = [Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) for w in map(words, texts)]
    top = list(range(len(texts)))

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for i, a in enumerate(bags):
        for j in range(i):
            both = sum((a & bags[j]).values())
            if 5 * both >= 4 * (sum(a.values()) + sum(bags[j].values()) - both):
                x, y = find(i), find(j)
                top[max(x, y)] = min(x, y)
    block, bagminhash.BUCKET_BLOCK = bagminhash.BUCKET_BLOCK, 40
    try:
        got = {r.k_id: r.rep.k_id for r in bagminhash.classes(docs(spark, texts)).collect()}
    finally:
        bagminhash.BUCKET_BLOCK = block
    assert got == {i: find(i) for i in range(len(texts))}


def test_urls_with_clashing_columns_and_long_ones(spark):
    rows = [(1, "http://x.net/" + "a" * 50_000, "mine"), (2, None, "mine"), (2, None, "mine")]
    df = spark.createDataFrame(rows, "page_id long, url string, verdict string")
    got = urls.judge(df).collect()
    assert len(got) == 3 and {r["verdict"] for r in got} == {"allow"} and urls.judge(df.filter("false")).count() == 0


def test_top_k_over_several_parts(spark):
    rng = np.random.default_rng(3)
    x = rng.integers(-3, 4, size=(300, 6))
    df = spark.createDataFrame([(i % 290, [float(v) / 64 for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
    part, block = mtree.PART, mtree.BLOCK
    mtree.PART, mtree.BLOCK = 90, 7
    try:
        whole = mtree.whole_numbers(df)
        got = {}
        for r in mtree.top_k(whole, whole.filter("id % 20 = 0 AND id >= 20"), 20).collect():
            got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    finally:
        mtree.PART, mtree.BLOCK = part, block
    for q, found in got.items():
        best = sorted((-int(x[q] @ v), i % 290) for i, v in enumerate(x) if i % 290 != q)[:20]
        assert sorted(found) == [(k, c, -s) for k, (s, c) in enumerate(best, 1)]
    assert len(got) == 14


def test_more_empty_tables(spark):
    none = docs(spark, ["x"]).filter("false")
    content = entry.read_file(entry.PLAIN_JSON)
    vocabulary = bpe.Vocabulary.from_json(content, P.PATTERN)
    assert bpe.decode(bpe.encode(none, vocabulary), vocabulary).count() == 0
    assert packing.pack_documents(none, vocabulary).count() == 0


def test_url_models_by_brute_force(spark):
    """Chances of every n-gram from the definition: contexts by growing length, kept if they pay for themselves."""
    rng = random.Random(4)
    texts = [("^" * urls.DEPTH + "".join(rng.choice("ab/c" if kind else "ab/") * rng.choice((1, 1, 3)) for _ in range(12)) + "$", kind) for kind in (0, 1) for _ in range(40)]
    grams = [(t[i : i + urls.DEPTH + 1], kind) for t, kind in texts for i in range(len(t) - urls.DEPTH)]

    def chance(gram, kind):
        p = lambda g, size: urls.UNIFORM if size < 0 else refined(g, size)

        def refined(g, size):
            context = g[-size - 1 : -1] if size else ""
            after = Counter(x[-1] for x, k in grams if k == kind and (not size or x[-size - 1 : -1] == context))
            n, shorter = sum(after.values()), p(g, size - 1)
            gain = sum(c * math.log(c / n / p(context + ch, size - 1)) for ch, c in after.items())
            if not n or (size and gain <= 0.5 * len(after) * math.log(n)):
                return shorter
            return (after[g[-1]] + len(after) * shorter) / (n + len(after))

        return p(gram, urls.DEPTH)

    counts = Counter(grams)
    rows = [(g, counts[g, 0] + counts[g, 1], counts[g, 0], counts[g, 1]) for g in sorted({g for g, _ in grams})]
    got = {r["gram"]: r["ratio"] for r in urls.log_ratios(spark.createDataFrame(rows, "gram string, places long, accepted long, rejected long")).collect()}
    some = rng.sample(sorted(got), 25)
    assert len(got) == len(rows) and all(abs(got[g] - 1e6 * (math.log(chance(g, 0)) - math.log(chance(g, 1)))) < 2 for g in some)
    none = spark.createDataFrame([("allow", True, 5000), ("allow", False, 1)], "ruled string, held_out boolean, score long")
    assert urls.threshold(none) == 0.0
    both = none.unionAll(spark.createDataFrame([("block", True, 1000), ("block", True, 5500), ("allow", True, 9000)], none.schema))
    assert urls.threshold(both) == 5000.0


def test_top_k_leaves_out_whole_parts(spark):
    """Far clusters: rows of a cell go only to the blocks whose queries may find something there."""
    rng = np.random.default_rng(5)
    centre = np.eye(6, dtype=int)[np.arange(300) % 6] * 400
    x = centre + rng.integers(-3, 4, size=(300, 6))
    df = spark.createDataFrame([(i, [float(v) / 64 for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
    part, cut, sizes = mtree.PART, common.cut, {}
    mtree.PART = 50
    try:
        common.cut = lambda d, name: sizes.setdefault(name, cut(d, name))
        whole = mtree.whole_numbers(df)
        got = mtree.top_k(whole, whole.filter("id % 20 = 0"), 5).collect()
    finally:
        mtree.PART, common.cut = part, cut
    opened = [r[0] for r in sizes["mtree-queries"].select(F.size("opened")).collect()]
    assert len(opened) == 15 and max(opened) == 1 < sizes["mtree-rows"].select("cell").distinct().count()
    for q in range(0, 300, 20):
        best = sorted((-int(x[q] @ v), i) for i, v in enumerate(x) if i != q)[:5]
        assert sorted((r["rank"], r["vec_id"], r["score"]) for r in got if r["query_id"] == q) == [(k, c, -s) for k, (s, c) in enumerate(best, 1)]


def test_components_deal_edges_out_twice(spark, monkeypatch):
    """Any edges come to the least node of their component, by rounds of two exchanges each."""
    import random

    rng, n = random.Random(3), 300
    edges = [(rng.randrange(n), rng.randrange(n)) for _ in range(160)] + [(i, i + 1) for i in range(300, 330)]
    edges = [(a, b) for a, b in edges if a != b] * 2
    least = list(range(331))
    for _ in least:
        for a, b in edges:
            least[a] = least[b] = min(least[a], least[b])
    plans, cut = [], bagminhash.common.cut
    monkeypatch.setattr(bagminhash.common, "cut", lambda df, name: plans.append(df._jdf.queryExecution().executedPlan().toString()) or cut(df, name))
    key = lambda i: i.to_bytes(2, "big")
    found = bagminhash.components(spark.createDataFrame([(key(a), key(b)) for a, b in edges], "a binary, b binary")).collect()
    assert sorted((bytes(r.node), bytes(r.comp)) for r in found) == [(key(i), key(c)) for i, c in enumerate(least) if i != c]
    assert plans and all(p.count("Exchange hashpartitioning") <= 2 for p in plans)
    assert not bagminhash.components(spark.createDataFrame([], "a binary, b binary")).collect()


def test_pieces_of_earlier_shards_are_not_encoded_again(monkeypatch):
    """A later shard gives its new pieces alone to the replay; ids are the same, also where what is known is forgotten."""
    import pyarrow as pa

    v = bpe.Vocabulary.from_json(entry.read_file(entry.PLAIN_JSON), entry.pattern())
    one, two = pa.array(["some words of a text", None, " led  twice "]), pa.array(["a text of words, new", "some led", ""])
    ids = lambda e, texts: [(ids.tolist(), counts.tolist()) for _, ids, counts in e.shard(texts)]
    alone = [ids(bpe.Encoder(v), one), ids(bpe.Encoder(v), two)]
    kept, asked = bpe.Encoder(v), []
    pieces = kept.pieces
    kept.pieces = lambda names: asked.append(names) or pieces(names)
    assert [ids(kept, one), ids(kept, two), ids(kept, one)] == [*alone, alone[0]]
    assert len(asked) == 2 and not set(asked[0]) & set(asked[1])
    monkeypatch.setattr(bpe, "KNOWN_BYTES", 0)
    assert [ids(kept, one), ids(kept, two)] == alone and len(asked) == 4
