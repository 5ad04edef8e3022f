"""Stages of the corpus pipeline against brute force on the small tables."""

import random
from collections import Counter, defaultdict

import corpus_pipeline as cp
import numpy as np
import pytest
from pyspark.sql import functions as F

from tests_llm_truth import ascii_lower, contaminated

from utilseq.llm import common, simhash_trie, toxicity_knn

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def docs(spark):
    df = spark.read.parquet(f"{SF}/documents.parquet")
    return df.withColumn("kept", F.lit("extra")).withColumn("component_id", F.lit(1.5))


def rows(df):
    return {r["doc_id"]: r["text"] for r in df.collect()}


def test_exact_stage(spark, docs):
    groups = defaultdict(list)
    for i, t in rows(docs).items():
        groups[t or ""].append(i)
    out = cp.drop_exact_copies(spark, docs, SF)
    assert out.schema == docs.schema and set(rows(out)) == {max(g) for g in groups.values()}


def shingles(t):
    w = ascii_lower(t).split()
    return {" ".join(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def test_near_stage(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    docs = cp.drop_exact_copies(spark, docs, SF).cache()
    have = sorted(rows(docs).items())
    sets, held = [shingles(t) for _, t in have], defaultdict(list)
    pairs = defaultdict(int)
    for k, s in enumerate(sets):
        for x in s:
            for j in held[x]:
                pairs[j, k] += 1
            held[x].append(k)
    sure = [(a, b) for (a, b), n in pairs.items() if n / len(sets[a] | sets[b]) >= 0.8]
    paired = {k for pair in sure for k in pair}
    comp = {r["doc_id"]: r["component_id"] for r in simhash_trie.similar_documents(docs).collect()}
    ids = [i for i, _ in have]
    caught = [comp[ids[a]] == comp[ids[b]] for a, b in sure]
    assert len(sure) >= 5 and sum(caught) >= 0.85 * len(caught)
    for k, i in enumerate(ids):  # documents below the threshold stay alone
        assert k in paired or not sets[k] or comp[i] == i
    out = cp.drop_near_copies(spark, docs, SF)
    assert out.schema == docs.schema and set(rows(out)) == {i for i, c in comp.items() if i == c}


def test_similar_links_need_no_pairs(spark):
    r = random.Random(1)
    base = ["".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(200)]
    copies = []
    for k in range(300):
        w = list(base)
        w[r.randrange(200)] = f"x{k}"
        copies.append((k, " ".join(w)))
    copies += [(1000 + k, " ".join("".join(r.choice("abcdefgh") for _ in range(5)) for _ in range(60))) for k in range(100)]
    df = spark.createDataFrame(copies, "doc_id bigint, text string")
    comp = {x["doc_id"]: x["component_id"] for x in simhash_trie.similar_documents(df).collect()}
    assert all(comp[k] == 0 for k in range(300)) and all(comp[1000 + k] == 1000 + k for k in range(100))


def test_similar_documents_keep_the_threshold(spark):
    """Twenty shingles each: 18 of 22 shared links (0.82), 17 of 23 does not (0.74); short texts compare whole."""
    w = [f"word{k}" for k in range(60)]
    texts = [w[:24], w[2:24] + w[40:42], w[30:54], w[33:57], ["a", "b"], ["A", "b"], ["a", "c"], [], []]
    df = spark.createDataFrame([(k, " ".join(t)) for k, t in enumerate(texts)], "doc_id bigint, text string")
    comp = {x["doc_id"]: x["component_id"] for x in simhash_trie.similar_documents(df).collect()}
    assert comp == {0: 0, 1: 0, 2: 2, 3: 3, 4: 4, 5: 4, 6: 6, 7: 7, 8: 7}
    edges = spark.createDataFrame([(0, 1), (2, 3), (4, 5), (4, 6)], "a bigint, b bigint")
    near = simhash_trie.similar_enough(edges, df, 0.8, 5)
    assert sorted(tuple(r) for r in near.collect()) == [(0, 1), (4, 5)]


def test_contamination_stage(spark, docs):
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    out = cp.drop_contaminated(spark, docs, SF)
    assert out.schema == docs.schema and set(rows(out)) == {i for i, t in rows(docs).items() if not contaminated(t, items)}


def test_toxic_stage_drops_what_the_query_predicts(spark, docs):
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    bad = {r["doc_id"] for r in toxicity_knn.score(docs, labels).where("predicted = 1").collect()}
    out = cp.drop_toxic(spark, docs, SF)
    assert out.schema == docs.schema and set(rows(out)) == set(rows(docs)) - bad


def test_stages_survive_odd_tables(spark, docs):
    odd = docs.limit(5).unionByName(docs.limit(5)).unionByName(docs.limit(3).withColumn("doc_id", F.lit(None).cast("bigint"))).unionByName(docs.limit(2).withColumn("text", F.lit(None).cast("string")))
    for table in (odd, docs.limit(0)):
        for name, stage in cp.STAGES:
            out = stage(spark, table, SF)
            assert out.count() <= 2 * table.count() and ("text" in out.columns), name
    kept = cp.drop_exact_copies(spark, odd, SF)
    assert kept.count() == kept.select("text").distinct().count()


def test_run_equals_stage_by_stage(spark):
    out = cp.run(spark, SF)
    df = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in cp.STAGES:
        df = stage(spark, df, SF)
    assert [n for n, _ in cp.STAGES] == ["toxicity", "exact_dedup", "near_dedup", "decontamination", "mixing"]
    assert sorted(out.select("doc_id", "epoch").collect()) == sorted(df.select("doc_id", "epoch").collect()) and out.count() > 0


def near_truth(texts, similarity=0.8):
    """Smallest member of every component, from all pairs of shingle sets."""
    sets = [shingles(t) for t in texts]
    root = list(range(len(texts)))

    def top(k):
        while root[k] != k:
            k = root[k]
        return k

    for b in range(len(sets)):
        for a in range(b):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return {k: top(k) for k in range(len(sets))}


def test_copies_that_resemble_only_their_original(spark):
    """Copies are at 0.85 of their original and at 0.73 of each other: only links to the original join them."""
    r = random.Random(7)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(6))
    texts = []
    for copies in (300, 40):
        base = [word() for _ in range(404)]
        family = [list(base) for _ in range(copies + 1)]
        for w in family[1:]:
            for at in r.sample(range(3, 80), 6):
                w[at * 5] = word()
        texts += [" ".join(w) for w in family]
    texts = r.sample(texts, len(texts))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    comp = {x["doc_id"]: x["component_id"] for x in simhash_trie.similar_documents(df).collect()}
    assert comp == near_truth(texts) and len(set(comp.values())) == 2


def test_short_texts_at_the_threshold_all_link(spark):
    """Eight words and the same with one more: four of five shingles. Every such pair links, and five of seven does not."""
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(6))
    texts = []
    for k in range(150):
        w = [word() for _ in range(9 + k % 3)]
        texts += [" ".join(w[:-1]), " ".join(w), " ".join(w[:-1] + [word(), word()])]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    comp = {x["doc_id"]: x["component_id"] for x in simhash_trie.similar_documents(df).collect()}
    assert comp == near_truth(texts) and all(comp[3 * k + 1] == 3 * k for k in range(150))


def test_mixing_stage_equals_sql(spark, docs, tmp_path):
    import duckdb

    from utilseq.llm import registry

    kept = docs.where("doc_id % 3 <> 1").withColumn("lang", F.when(F.col("doc_id") % 7 == 0, None).otherwise(F.col("lang")))
    kept.coalesce(1).write.parquet(str(tmp_path / "kept"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW kept AS SELECT * FROM '{tmp_path}/kept/*.parquet'")
    cur = con.execute(registry._op6("kept"))
    names = [x[0] for x in cur.description]
    want = Counter(tuple(dict(zip(names, r, strict=True))[c] for c in ("doc_id", "domain", "lang", "source", "epoch", "n_tokens")) for r in cur.fetchall())
    out = cp.mix_sources(spark, kept, SF).select("doc_id", "leaf_domain", "lang", "source", "epoch", "n_tokens")
    assert Counter(tuple(r) for r in out.collect()) == want and want


def test_signatures_lose_no_link(spark, monkeypatch):
    monkeypatch.setattr(simhash_trie, "CROWD", 1)  # every shared shingle counts as crowded
    test_similar_documents_keep_the_threshold(spark)
    test_copies_that_resemble_only_their_original(spark)
    test_short_texts_at_the_threshold_all_link(spark)


def test_signatures_bound_the_difference():
    r = random.Random(2)
    for _ in range(200):
        a = {r.getrandbits(64) for _ in range(r.randint(1, 900))}
        b = set(r.sample(sorted(a), r.randint(0, len(a)))) | {r.getrandbits(64) for _ in range(r.randint(0, 300))}
        x, y = (np.frombuffer(simhash_trie.signature(np.array(sorted(s), np.uint64)), np.uint64) for s in (a, b))
        assert np.bitwise_count(x ^ y).sum() <= len(a ^ b)


def test_fingerprint_tries_give_the_first_links(spark, monkeypatch):
    """Without the rounds over prefix shingles only the joined tries are left: they span every component at four bits."""
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(6))
    texts = []
    for _ in range(12):
        w = [word() for _ in range(400)]
        texts += [" ".join(w), " ".join(w[:-1] + [word()]), " ".join(w[:-2] + [word(), word()]), " ".join(word() for _ in range(40))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    fps = [simhash_trie.fingerprint(t.encode()) for t in texts]
    close = {(a, b) for b in range(len(fps)) for a in range(b) if (fps[a] ^ fps[b]).bit_count() <= 4}
    edges = {tuple(x) for x in simhash_trie.trie_edges(df, df).collect()}
    root = list(range(len(texts)))
    for a, b in sorted(edges):
        x, y = sorted((root[a], root[b]))
        root = [x if k == y else k for k in root]
    assert edges <= close and len(close) >= 12 and all(root[a] == root[b] for a, b in close)
    monkeypatch.setattr(simhash_trie, "ROUNDS", ())
    comp = {x["doc_id"]: x["component_id"] for x in simhash_trie.similar_documents(df).collect()}
    assert comp == dict(enumerate(root))


def test_few_edges_are_joined_without_rounds(spark):
    """Chains, cycles, hubs and random edges: the nodes and roots of the rounds, in a job or two."""
    r = random.Random(5)
    edges = [(k, k + 1) for k in range(100, 160)] + [(7, 9), (9, 8), (8, 7), (3, 3)] + [(1000, 1001 + k) for k in range(50)]
    edges += [(r.randrange(2000, 2300), r.randrange(2000, 2300)) for _ in range(200)] + [(-5, 2**40), (2**40, 6)]
    df = spark.createDataFrame(edges, "a bigint, b bigint")
    sc, found, jobs = spark.sparkContext, {}, {}
    for held in (0, 1000):
        sc.setJobGroup(f"few-edges-{held}", "")
        found[held] = {x["node"]: x["root"] for x in common.components(df, held).collect()}
        jobs[held] = len(sc.statusTracker().getJobIdsForGroup(f"few-edges-{held}"))
    assert found[0] == found[1000] and found[0][6] == -5 and 3 not in found[0] and jobs[1000] <= 8 < jobs[0]
    assert common.components(df.where("a = b"), 1000).count() == 0


def test_driver_lets_go_of_finished_rounds(spark, monkeypatch):
    """The near stage asks for the driver's garbage after its first links and every round, and gathers no list of rows."""
    df = spark.createDataFrame([(k, " ".join(f"w{(k // 3) * 100 + j}" for j in range(40))) for k in range(300)], "doc_id bigint, text string")
    calls, taken, collect = [], [], type(df).collect
    freed = simhash_trie.release
    monkeypatch.setattr(simhash_trie, "release", lambda s: calls.append(1) or freed(s))
    monkeypatch.setattr(type(df), "collect", lambda self: taken.append(len(rows := collect(self))) or rows)
    result = simhash_trie.similar_documents(df)
    assert len(calls) >= 2 and max(taken, default=0) <= 1
    assert {x["doc_id"]: x["component_id"] for x in collect(result)} == {k: k - k % 3 for k in range(300)}
