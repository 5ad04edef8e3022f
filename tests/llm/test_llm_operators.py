"""Operators against brute force on small tables, with nulls, empties, very long texts, ties and repeats."""

import hashlib
import math
import os
import subprocess
import random
import re
import sys
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from utilseq.llm import cdc_dedup, lsm_dedup, mixing, pii_bootstrap, simhash_trie, suffix_decontam, suffix_dedup, token_rollup, toxicity_knn, url_templates
from utilseq.llm.common import components
from utilseq.llm import induced_sort
from utilseq.llm.induced_sort import Workspace, suffix_array

SF = "/root/testdata/sf0.001"
DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint, kept string, rid int, digest string"


def sentence(r, n):
    return " ".join("".join(r.choice("aeioutrnslé") for _ in range(r.randint(2, 8))) for _ in range(n))


@pytest.fixture(scope="module")
def odd_rows():
    r = random.Random(3)
    base, other, passage = sentence(r, 150), sentence(r, 120), sentence(r, 70)
    words = base.split()
    near = [" ".join(words[:k] + ["changed"] + words[k + 1 :]) for k in (3, 70, 149)]
    texts = [base, base, base, *near, other, other + "\n" + passage, passage, sentence(r, 40) + " " + passage + " " + sentence(r, 40), None, "", "  \n", "a", "a", "word " * 9000, "x" * 5000, "ÄÖ " * 300, "\x00\x01 odd", "Mixed CASE Text here."]
    rows = [(k, t, r.choice(["en", "de", None]), r.choice(["src1", "src12", None, "odd"]), len(t or "")) for k, t in enumerate(texts)]
    rows += [(0, base, "en", "src1", 1), (None, base, None, None, None), (None, "alone without id", "en", "src3", 1), (40, sentence(r, 30), "en", "src1", 1)]
    return [(*x, "kept?", 7, "d") for x in rows]


@pytest.fixture(scope="module")
def odd(spark, odd_rows):
    return spark.createDataFrame(odd_rows, DOC).repartition(3).cache()


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOC)


def bag(df, *cols):
    return Counter(tuple(r) for r in df.select(*cols).collect())


# ---- 1
def test_token_counts_match_the_encoder(spark, docs, odd):
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in token_rollup.load_vocabulary(token_rollup.TOKENIZERS).splitlines() if x)}
    enc = tiktoken.Encoding("t", pat_str=token_rollup.piece_pattern(token_rollup.TOKENIZERS), mergeable_ranks=ranks, special_tokens={})
    for table in (docs, odd):
        want = defaultdict(lambda: [0, 0, 0])
        for r in table.collect():
            t = r["text"] or ""
            for k, v in enumerate((1, len(enc.encode_ordinary(t)), len(t.encode()))):
                want[r["source"], r["lang"]][k] += v
        got = {(r["source"], r["lang"]): [r["n_docs"], r["n_tokens"], r["n_bytes"]] for r in token_rollup.count_documents(table).collect()}
        assert got == dict(want)


def test_token_deltas(spark, tmp_path):
    roll = token_rollup.TokenRollup(spark, str(tmp_path / "roll"))
    make = lambda rows: spark.createDataFrame(rows, "sign int, text string, source string, lang string")
    assert roll.totals().count() == 0
    assert roll.commit("a", make([(1, "one two", "s", "en"), (1, "three", "s", None), (1, None, "s", "en")]))
    before = roll.totals().collect()
    assert not roll.commit("a", make([(1, "again", "s", "en")])) and roll.totals().collect() == before
    assert roll.commit("b", make([(-1, "one two", "s", "en"), (1, "one two three", "s", "en"), (-1, "three", "s", None)]))
    got = {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in roll.totals().collect()}
    assert got == {("s", "en"): (2, 3)}
    roll.compact()
    assert not roll.commit("b", make([(1, "x", "s", "en")]))
    assert {(r["source"], r["lang"]): (r["n_docs"], r["n_tokens"]) for r in roll.totals().collect()} == got


@pytest.mark.parametrize("stop", ["before the base", "after the base"])
def test_a_stop_inside_compaction_counts_nothing_twice(spark, tmp_path, stop, monkeypatch):
    roll = token_rollup.TokenRollup(spark, str(tmp_path / "roll"))
    make = lambda text: spark.createDataFrame([(1, text, "s", "en")], "sign int, text string, source string, lang string")
    roll.commit("a", make("one two"))
    roll.commit("b", make("three"))
    got = lambda: [(r["n_docs"], r["n_tokens"]) for r in roll.totals().collect()]
    fs = token_rollup.TokenRollup._fs

    def broken(self, where):
        if "/deltas/batch=" in where:
            raise OSError("lost")
        return fs(self, where)

    if stop == "after the base":
        monkeypatch.setattr(token_rollup.TokenRollup, "_fs", broken)
        with pytest.raises(OSError):
            roll.compact()
        monkeypatch.undo()
    else:
        roll._parts()[0].withColumn("batch", F.lit(None).cast("string")).write.parquet(str(tmp_path / "roll" / "base" / "00000000"))
        os.remove(tmp_path / "roll" / "base" / "00000000" / "_SUCCESS")
    assert got() == [(2, 3)]
    roll.compact()
    assert got() == [(2, 3)] and roll.batches() == {"a", "b"} and not roll.commit("a", make("x"))


# ---- 2
def exact_truth(rows):
    groups = defaultdict(list)
    for i, t in rows:
        groups[t or ""].append(i)
    out = []
    for i, t in rows:
        ids = [x for x in groups[t or ""] if x is not None]
        keep = max(ids) if ids else None
        out.append((i, keep, len(groups[t or ""]), i == keep, hashlib.sha256((t or "").encode()).hexdigest()))
    return Counter(out)


def test_exact_dedup(odd, odd_rows, docs, none):
    cols = ("doc_id", "keep_id", "group_size", "kept", "text_sha256")
    assert bag(lsm_dedup.deduplicate(odd), *cols) == exact_truth([r[:2] for r in odd_rows])
    assert bag(lsm_dedup.deduplicate(docs), *cols) == exact_truth([(r["doc_id"], r["text"]) for r in docs.collect()])
    assert lsm_dedup.deduplicate(none).count() == 0


def test_bytes_settle_digest_collisions(odd, odd_rows):
    weak = lambda c: F.unhex(F.sha2(F.length(F.coalesce(c, F.lit(""))).cast("string"), 256))
    cols = ("doc_id", "keep_id", "group_size", "kept", "text_sha256")
    assert bag(lsm_dedup.deduplicate(odd, digest=weak), *cols) == exact_truth([r[:2] for r in odd_rows])


def test_index_probe_and_filters(spark, docs):
    digests = docs.select("doc_id", lsm_dedup.text_digest().alias("digest"))
    index = lsm_dedup.LsmIndex(spark, keep="min")
    index.ingest(digests.where("doc_id < 100"))
    index.ingest(digests.where("doc_id between 100 and 149"))
    known = {bytes(r["digest"]): r["doc_id"] for r in digests.where("doc_id < 150").orderBy(F.desc("doc_id")).collect()}
    want = {(r["doc_id"], known[bytes(r["digest"])]) for r in digests.collect() if bytes(r["digest"]) in known}
    assert {(r["doc_id"], r["keep_id"]) for r in index.probe(digests).collect()} == want
    level = {bytes(r["digest"]): r["keep_id"] for r in index.compact().collect()}
    assert level == known
    rows = list(lsm_dedup.memtable_runs([type("B", (), {"column": lambda self, k: type("C", (), {"to_pylist": lambda s: [[1, 2, 3], [b"a" * 32, b"b" * 32, b"a" * 32]][k]})()})()], False, limit=2))
    assert len(rows) == 2 and all(b.column("kind").to_pylist().count("filter") >= 1 for b in rows)


def test_compaction_in_levels_and_filters_on_the_way(docs, odd, odd_rows, monkeypatch):
    cols = ("doc_id", "keep_id", "group_size", "kept", "text_sha256")
    want = exact_truth([r[:2] for r in odd_rows])
    monkeypatch.setattr(lsm_dedup, "FANOUT", 2)
    assert bag(lsm_dedup.deduplicate(odd), *cols) == want
    monkeypatch.setattr(lsm_dedup, "BROADCAST_BYTES", 0)  # no filter fits: every row looks its digest up
    assert bag(lsm_dedup.deduplicate(odd), *cols) == want


# ---- 3
def contamination_truth(docs, items, window=10):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    wins = defaultdict(set)
    for i, t in items:
        w = low(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            wins[tuple(w[k : k + window])].add(str(i))
    sizes, out = {len(w) for w in wins}, []
    for i, t in docs:
        w, hit, its = low(t), set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if tuple(w[k : k + n]) in wins:
                    hit.update(range(k, k + n))
                    its |= wins[tuple(w[k : k + n])]
        out.append((i, len(w), len(hit), len(its), hashlib.sha256(",".join(sorted(its)).encode()).hexdigest(), bool(hit)))
    return Counter(out)


def test_decontamination(spark, odd, odd_rows, docs, none, monkeypatch):
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    items = [(r["item_id"], r["text"]) for r in bench.collect()]
    words = odd_rows[0][1].split()
    extra = [(900, " ".join(words[4:30])), (901, "a"), (901, "mixed case"), (902, None), (903, ""), (None, "word"), (10, " ".join(words[40:49])), (904, " ".join(words[4:30]).upper()), (905, "word word")]
    more = bench.unionByName(spark.createDataFrame(extra, "item_id bigint, text string"))
    cols = ("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    assert bag(suffix_decontam.contamination(docs, bench), *cols) == contamination_truth([(r["doc_id"], r["text"]) for r in docs.collect()], items)
    truth = contamination_truth([r[:2] for r in odd_rows], items + [x for x in extra if x[0] is not None])
    assert bag(suffix_decontam.contamination(odd, more), *cols) == truth
    kept = suffix_decontam.decontaminate(odd, more)
    assert kept.schema == odd.schema and kept.count() == sum(n for r, n in truth.items() if not r[-1])
    assert suffix_decontam.contamination(odd, bench.limit(0)).where("contaminated").count() == 0
    assert suffix_decontam.contamination(none, bench).count() == 0
    monkeypatch.setattr(suffix_decontam, "SHARD_WORDS", 500)
    assert bag(suffix_decontam.contamination(odd, more, block_words=150), *cols) == truth  # many blocks, one after another
    assert bag(suffix_decontam.decontaminate(odd, more, block_words=400), "text") == bag(kept, "text")


def test_longest_matches_and_places(spark):
    a, b = [f"a{k}" for k in range(30)], [f"b{k}" for k in range(10)]
    bench = spark.createDataFrame([("A", " ".join(a)), ("B", " ".join(b)), ("C", "c1 c2"), (None, " ".join(f"n{k}" for k in range(12)))], "item_id string, text string")
    texts = [(1, "x y " + " ".join(a[5:25]) + " z"), (2, " ".join([*a[:10], *b])), (3, "c1 c2 c2 c1 c2"), (4, " ".join([*a[0:12], "-", "q", *a[12:30]])), (5, " ".join(f"n{k}" for k in range(11)))]
    for block_words in (1 << 20, 1):
        got = {r["doc_id"]: r for r in suffix_decontam.contamination(spark.createDataFrame(texts, "doc_id int, text string"), bench, block_words=block_words).collect()}
        found = {i: sorted(tuple(m) for m in r["matches"]) for i, r in got.items() if i != 5}
        assert found[1] == [("A", 2, 5, 20)] and got[1]["longest_words"] == 20
        assert found[2] == [("A", 0, 0, 10), ("B", 10, 0, 10)] and got[2]["longest_words"] == 10  # neighbours are two matches
        assert found[3] == [("C", 0, 0, 2), ("C", 3, 0, 2)] and found[4] == [("A", 0, 0, 12), ("A", 13, 12, 18)]
        assert got[5]["n_hit"] == 11 and got[5]["n_items"] == 0 and got[5]["contaminated"]


# ---- 4
def test_url_rules_and_parts(spark):
    urls = ["https://A.Example.NET/en/5?x=1", "http://example.net/fr/1", "https://x.example.com/de/2.html#t", "ftp://notexample.com/de/", "http://fr.org/fr/x", "nothing", None, "http://host", "a://b://c/d", "http://example.com/de", "x://net/"]
    pages = spark.createDataFrame([(k, u, "x", "y") for k, u in enumerate(urls)], "page_id bigint, url string, host string, rule string")
    labels = spark.createDataFrame([(0, 1)], "page_id bigint, bad int")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_templates.filter_urls(pages, labels).collect()}
    assert got[0] == ("a.example.net", "/en/5", "example.net/en/", "allow")
    assert got[1][2:] == ("net/", "block") and got[2][2:] == ("example.com/de/", "block") and got[3][2] is None
    assert got[4][2:] == ("org/fr/", "allow") and got[5][:3] == ("", "", None) and got[6][:3] == ("", "", None)
    assert got[7][:3] == ("host", "", None) and got[8][:2] == ("b:", "//c/d") and got[9][2] is None and got[10][2] == "net/"
    assert url_templates.filter_urls(pages.limit(0), labels).count() == 0


def test_url_templates_learn(spark):
    rows = [(k, f"https://shop.test/{'deals' if k % 2 else 'items'}/{k}/view") for k in range(400)] + [(1000 + k, f"https://shop.test/tag/name{k}") for k in range(60)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string")
    labels = spark.createDataFrame([(k, int(k % 2 == 1 and k % 20 != 1)) for k in range(300)] + [(5, 1), (7, None)], "page_id bigint, bad int")
    got = {r["page_id"]: r for r in url_templates.filter_urls(pages, labels).collect()}
    assert got[399]["template"] == "shop.test/deals/*/view" and got[399]["verdict"] == "block"
    assert got[398]["verdict"] == "allow" and got[1003]["template"] == "shop.test/tag/*"


def test_url_tree_has_no_depth_limit(spark):
    deep = "/".join(f"p{k}" for k in range(9))
    rows = [(k, f"http://h.test/{deep}/name{k}/end") for k in range(40)] + [(100 + k, f"http://h.test/{deep}/{k}") for k in range(5)] + [(200, "http://h.test/a/b/77/c/d/e/f"), (200, "http://h.test/a/b/77/c/d/e/f"), (300, None)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string").withColumn("node", F.lit("x")).withColumn("segs", F.lit("y"))
    got = {r["page_id"]: r["template"] for r in url_templates.filter_urls(pages, spark.createDataFrame([], "page_id bigint, bad int")).collect()}
    assert got[7] == f"h.test/{deep}/*/end" and got[103] == f"h.test/{deep}/*" and got[200] == "h.test/a/b/*/c/d/e/f" and got[300] == ""


def test_native_plans_have_no_python(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    labels = spark.read.parquet(f"{SF}/labels.parquet").select(F.col("doc_id").alias("page_id"), F.col("toxic").alias("bad"))
    for df in (url_templates.filter_urls(pages, labels), mixing.mix(spark.read.parquet(f"{SF}/documents.parquet"))):
        assert not re.search("Python|Pandas|Arrow", df._jdf.queryExecution().toString())


# ---- 5
def base_truth(t):
    pats = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}
    out = []
    for k, p in pats.items():
        for m in re.finditer(p, t):
            d = re.sub("[^0-9]", "", m.group())
            total = sum(sum(divmod(int(c) * (1 + j % 2), 10)) for j, c in enumerate(reversed(d)))
            ok = {"email": True, "ip": all(int(x) <= 255 for x in m.group().split(".")) if k == "ip" else 0, "card": 12 <= len(d) <= 19 and total % 10 == 0, "phone": 9 <= len(d) <= 15}[k]
            if ok:
                out.append((m.start(), m.end(), k))
    return sorted(out, key=lambda s: (s[0], list(pats).index(s[2])))


CASES = ["a@b.c", "x.y+z@host.example.com.", "a@b@c.d@e.f", "@a.b", "..@..", "é@a.bc", "1.2.3.4 256.1.1.1 1.2.3.4.5.6.7.8 001.02.3.4", "4111 1111 1111 1111 and 4111-1111-1111-1111", "5" * 25, "+1 (017) 555-7713 +123", "+49 30 12345678901234567", "mail me at joe@x.y, or +44 20 7946 0958!", "", "a" * 3000 + "@", "1.2.3.4@5.6"]


@pytest.mark.parametrize("text", CASES)
def test_base_spans(text):
    assert pii_bootstrap.base_spans(text) == base_truth(text)


def test_base_spans_at_random():
    r = random.Random(1)
    for _ in range(3000):
        t = "".join(r.choice("ab1259.@+- ()é%4_") for _ in range(r.randint(0, 40)))
        assert pii_bootstrap.base_spans(t) == base_truth(t), t


def test_pii(docs, odd, none):
    for table in (docs, odd):
        want = Counter()
        for r in table.collect():
            s = base_truth(r["text"] or "")
            want[(r["doc_id"], *[sum(x[2] == k for x in s) for k in pii_bootstrap.KINDS], hashlib.sha256(pii_bootstrap.joined(s).encode()).hexdigest())] += 1
        assert bag(pii_bootstrap.extract(table), "doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256") == want
    assert pii_bootstrap.extract(none).count() == 0


def test_pii_bootstrap_discovers(spark):
    r = random.Random(4)
    known = [f"please contact user{k}@host.example about it {sentence(r, 5)}" for k in range(12)]
    hidden = ["please contact user99(at)1234567host about it " + sentence(r, 4), "nothing else 12345678 here now " + sentence(r, 3)]
    df = spark.createDataFrame(list(enumerate(known + hidden)), "doc_id bigint, text string")
    got = {x["doc_id"]: x for x in pii_bootstrap.extract(df).collect()}
    assert got[12]["spans"] == "email:15:36" and got[12]["n_discovered"] == 1 and got[12]["n_email"] == 0
    assert got[13]["spans"] == "" and got[0]["spans"] == "email:15:33"


def test_names_without_digits_and_long_words(spark, monkeypatch):
    r = random.Random(8)
    long = "x" * 5000
    known = [f"owner mail {long} user{k}@host.example is valid {sentence(r, 6)}" for k in range(8)]
    hidden = [f"owner mail {long} JaneDoe is valid " + sentence(r, 5), "owner mail y JaneDoe was valid"]
    df = spark.createDataFrame([*enumerate(known + hidden), (20, None), (21, "")], "doc_id bigint, text string").withColumn("near", F.lit("n")).withColumn("rid", F.lit("r"))
    for limit in (pii_bootstrap.BROADCAST_BYTES, 0):
        monkeypatch.setattr(pii_bootstrap, "BROADCAST_BYTES", limit)
        got = {x["doc_id"]: x["spans"] for x in pii_bootstrap.extract(df).collect()}
        assert got[8] == f"email:{12 + 5000}:{19 + 5000}" and got[9] == got[20] == got[21] == ""


def plain_patterns(texts):
    """Trusted patterns by definition, with dictionaries."""
    seeds, edges = defaultdict(set), defaultdict(lambda: [None, 0])
    spans = [base_truth(t) for t in texts]
    for t, s in zip(texts, spans, strict=True):
        for x in pii_bootstrap.contexts(t, s, None):
            for p in x["patterns"]:
                if x["kind"]:
                    seeds[p].add(x["instance"])
    uses = Counter((p, x["kind"] is not None) for t, s in zip(texts, spans, strict=True) for x in pii_bootstrap.contexts(t, s, None) for p in x["patterns"])
    kept = {p for p, s in seeds.items() if len(s) >= pii_bootstrap.MIN_SEEDS and 10 * uses[p, True] >= pii_bootstrap.MIN_SHARE * (uses[p, True] + uses[p, False])}
    for t, s in zip(texts, spans, strict=True):
        for x in pii_bootstrap.contexts(t, s, None):
            for p in kept & set(x["patterns"]):
                edges[p, x["instance"]][0] = x["kind"]
                edges[p, x["instance"]][1] += 1
    trust = {i: float(k is not None) for (_, i), (k, _) in edges.items()}
    score = {}
    for _ in range(pii_bootstrap.ROUNDS):
        for p in kept:
            mine = [(min(n, 3), trust[i]) for (q, i), (_, n) in edges.items() if q == p]
            score[p] = sum(n * x for n, x in mine) / (sum(n for n, _ in mine) + pii_bootstrap.SMOOTH)
        for i in trust:
            doubt = math.prod(1 - min(score[q], 0.999) for (q, x) in edges if x == i)
            trust[i] = 1.0 if any(k for (_, x), (k, _) in edges.items() if x == i) else 1 - doubt
    return {p: round(x, 9) for p, x in score.items() if x >= pii_bootstrap.MIN_SCORE}


def test_patterns_by_definition(spark):
    r = random.Random(21)
    fill = lambda: r.choice(["call", "me", "now", "id", "7", "Bob", "x9"])
    texts = [" ".join([fill(), fill(), r.choice([f"u{k}@a.bc", "1.2.3.%d" % k, "Bob", "n%d" % k]), fill(), fill(), fill()]) for k in range(150)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    keyed = df.select(F.col("doc_id").alias("rid"), "doc_id", "text")
    near = pii_bootstrap.scan(keyed).select(F.explode("near").alias("x")).select("x.instance", F.explode("x.patterns").alias("pattern"))
    found = pii_bootstrap.occurrences(keyed, near.groupBy("pattern").agg(F.countDistinct("instance").alias("seeds"), F.count("*").alias("n")).where(F.col("seeds") >= pii_bootstrap.MIN_SEEDS))
    got = {x["pattern"]: round(x["score"], 9) for x in pii_bootstrap.score_patterns(found.select("instance", "kind", "pattern")).collect()}
    assert got == plain_patterns(texts) and got


# ---- 6
def test_water_fill(spark):
    rows = [("r", "a", 1, 10, 100), ("r", "b", 1, 30, 100), ("r", "c", 2, 1000, 100), ("q", "a", 3, 5, 7), ("q", "b", 1, 9, 7)]
    df = spark.createDataFrame(rows, "p string, k string, weight long, cap long, amount long").select("p", "k", *[F.col(c).cast("decimal(38,0)").alias(c) for c in ("weight", "cap", "amount")])
    got = {(r["p"], r["k"]): int(r["given"]) for r in mixing.water_fill(df, ["p"], "k").collect()}
    assert got == {("r", "a"): 10, ("r", "b"): 30, ("r", "c"): 60, ("q", "a"): 5, ("q", "b"): 2}


def test_mix(docs, odd, none):
    for table in (docs, odd):
        t = mixing.Targets(share=120, max_epochs=2)
        out = mixing.mix(table, t).collect()
        rows = mixing.with_leaf(table, t).collect()
        have, used = Counter(), Counter()
        for r in rows:
            have[r["leaf_domain"], r["leaf_lang"], r["leaf_source"]] += r["leaf_tokens"]
        budgets = mixing.leaf_budgets(mixing.with_leaf(table, t).groupBy(*mixing.LEAF).agg(F.sum("leaf_tokens").alias("tokens")).where("tokens > 0").select(*[F.col(a).alias(b) for a, b in zip(mixing.LEAF, ("domain", "lang", "source"), strict=True)], "tokens"), t)
        budget = {(r["domain"], r["lang"], r["source"]): r["budget"] for r in budgets.collect()}
        for r in out:
            used[r["leaf_domain"], r["lang"] or "none", r["source"] or "none"] += r["n_tokens"]
        goal = min(sum(have.values()) * 120 // 100, 2 * sum(have.values()))
        assert goal - 3 * len(budget) <= sum(budget.values()) <= goal
        sizes = {k: max(x["leaf_tokens"] for x in rows if (x["leaf_domain"], x["leaf_lang"], x["leaf_source"]) == k) for k in budget}
        for k, b in budget.items():
            assert b <= 2 * have[k] and used[k] <= b
            if len({x["doc_id"] for x in rows}) == len(rows):
                assert b - used[k] <= sizes[k]
    assert mixing.mix(none).count() == 0


# ---- 7
def gear_cuts(t):
    from utilseq.llm.common import GEAR

    h, last, out = 0, 0, []
    for k, b in enumerate(t):
        h = ((h << 1) + int(GEAR[b])) & ((1 << 64) - 1)
        if h >> (64 - cdc_dedup.MASK_BITS) == 0 and k + 1 - last >= cdc_dedup.MIN_SIZE:
            out.append(k + 1)
            last = k + 1
    return out


def test_chunk_boundaries():
    r = random.Random(2)
    t = sentence(r, 3000).encode()
    got = cdc_dedup.boundaries(t)
    assert got[-1] == len(t) and got == sorted(set(got))
    assert [c for c in gear_cuts(t)] == [c for c in got if c != len(t) or c in gear_cuts(t)]
    sizes = np.diff([0, *got])
    assert sizes[:-1].min() >= cdc_dedup.MIN_SIZE and sizes.max() <= cdc_dedup.MAX_SIZE
    shifted = cdc_dedup.boundaries(b"inserted words " + t)
    tail = {len(t) - c for c in got} & {len(t) + 15 - c for c in shifted}
    assert len(tail) > 0.95 * len(got)
    period = b"abcdefghij klm nop qrs tuv wxyz, again and again and "
    if not gear_cuts(period * 40):  # no boundary at all: cut at the same places of the period wherever it starts
        one, two = cdc_dedup.boundaries(period * 90), cdc_dedup.boundaries(b"1234567" + period * 90)
        assert {c % len(period) for c in one[1:-2]} == {(c - 7) % len(period) for c in two[1:-2]}
    assert cdc_dedup.boundaries(b"z" * 5000)[-1] == 5000 and cdc_dedup.boundaries(b"") == []


def chunk_truth(rows):
    place = {}
    for rid, (i, t) in enumerate(rows):
        raw = (t or "").encode()
        ends = cdc_dedup.boundaries(raw)
        for a, b in zip([0, *ends[:-1]], ends, strict=False):
            if b - a >= cdc_dedup.MIN_SIZE:
                place.setdefault(raw[a:b], []).append((i, rid, a))
    out = []
    for rid, (i, t) in enumerate(rows):
        raw = (t or "").encode()
        ends = cdc_dedup.boundaries(raw)
        dup = [(a, b) for a, b in zip([0, *ends[:-1]], ends, strict=False) if b - a >= cdc_dedup.MIN_SIZE and min(place[raw[a:b]]) != (i, rid, a)]
        runs = cdc_dedup._runs(dup, cdc_dedup.MIN_RUN)
        out.append((i, len(raw), len(ends), len(dup), sum(b - a for a, b in runs), ",".join(f"{a}:{b}" for a, b in runs)))
    return Counter(out)


def test_chunk_dedup(docs, odd, none):
    cols = ("doc_id", "n_bytes", "n_chunks", "n_dup_chunks", "n_removed", "spans")
    assert bag(cdc_dedup.report(docs), *cols) == chunk_truth([(r["doc_id"], r["text"]) for r in docs.orderBy("doc_id").collect()])
    unique = odd.where("doc_id is not null").dropDuplicates(["doc_id"])
    assert bag(cdc_dedup.report(unique), *cols) == chunk_truth([(r["doc_id"], r["text"]) for r in unique.orderBy("doc_id").collect()])
    whole = cdc_dedup.report(odd)
    assert whole.count() == odd.count() and cdc_dedup.report(none).count() == 0
    cut = {r["doc_id"]: r["text"] for r in cdc_dedup.remove(unique).collect()}
    left = {r["doc_id"]: r for r in cdc_dedup.report(unique).collect()}
    assert all(len((cut[i] or "").encode()) >= left[i]["n_bytes"] - left[i]["n_removed"] for i in cut)
    assert len(cut[1]) < len(cut[0]) and cdc_dedup.remove(unique).schema == odd.schema


def test_every_repeated_chunk_goes(spark):
    """Every repeated chunk of copies below 96 bytes and of passages of 51 words goes, however short the run."""
    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(6))
    texts = []
    for words in [12] * 20 + [51] * 60:
        passage = " ".join(word() for _ in range(words))
        texts += [" ".join([*(word() for _ in range(30)), passage, *(word() for _ in range(30))]) if words > 12 else passage for _ in range(2)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    out = {x["doc_id"]: x["n_removed"] for x in cdc_dedup.report(df).collect()}
    for k in range(0, len(texts), 2):
        one, two = ([t[a:b] for a, b in zip([0, *ends], ends, strict=False)] for t in (texts[k].encode(), texts[k + 1].encode()) for ends in [cdc_dedup.boundaries(t)])
        assert out[k] == 0 and out[k + 1] == sum(len(c) for c in two if len(c) >= 32 and c in one)


# ---- 8
def fingerprint_truth(t):
    w = [x for x in re.split(r"[\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")) if x]
    if not w:
        return 0
    h = [xxhash.xxh64_intdigest(" ".join(w[k : k + 4]).encode(), 42) for k in range(max(1, len(w) - 3))]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def linked(fps, bits):
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(fps)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= bits:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return [find(x) for x in range(len(fps))]


def test_simhash(docs, odd, odd_rows, none):
    for rows, table in (([(r["doc_id"], r["text"]) for r in docs.orderBy("doc_id").collect()], docs), ([r[:2] for r in odd_rows], odd)):
        fps = [fingerprint_truth(t) for _, t in rows]
        roots, least = linked(fps, 4), {}
        for (i, _), g in zip(rows, roots, strict=True):
            if i is not None:
                least[g] = min(i, least.get(g, i))
        want = Counter((i, f"{f:016x}", least.get(g)) for (i, _), f, g in zip(rows, fps, roots, strict=True))
        assert bag(simhash_trie.near_duplicates(table), "doc_id", "fingerprint", "component_id") == want
    assert simhash_trie.near_duplicates(none).count() == 0


@pytest.mark.parametrize(("bits", "limit"), [(1, simhash_trie.HOT), (2, simhash_trie.HOT), (3, 150), (4, simhash_trie.HOT), (4, 150), (4, 20), (6, simhash_trie.HOT), (6, 100)])
def test_trie_links_span_all_components(spark, bits, limit):
    """Small limits split the node pairs around the seeds, the smallest down to the middle of the key."""
    r = random.Random(bits)
    seeds = [r.getrandbits(64) for _ in range(40)]
    fps = set(seeds)
    for s in seeds[:12]:
        for _ in range(60):
            x = s
            for _ in range(r.randint(0, bits + 2)):
                x ^= 1 << r.randrange(64)
            fps.add(x)
    base = r.getrandbits(64) & ~0xFF
    fps |= {base | k for k in range(256)}  # a dense ball at the trie's bottom
    fps = sorted(fps)
    df = spark.createDataFrame([(f - (1 << 64) if f >> 63 else f,) for f in fps], "fp bigint")
    got = {x["node"]: x["root"] for x in components(simhash_trie.links(df, bits, limit=limit)).collect()}
    roots, ours = linked(fps, bits), []
    for f in fps:
        s = f - (1 << 64) if f >> 63 else f
        ours.append(got.get(s, s))
    assert len(set(roots)) == len(set(ours)) == len(set(zip(roots, ours, strict=True)))


def test_components(spark):
    chain = [(k, k + 1) for k in range(60)] + [(100, 105), (105, 101), (7, 7), (200, 203)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(chain, "a bigint, b bigint")).collect()}
    assert got == {**dict.fromkeys(range(61), 0), 100: 100, 101: 100, 105: 100, 200: 200, 203: 200}


# ---- 9
@pytest.mark.parametrize("seed", range(30))
def test_suffix_array(seed, monkeypatch):
    r = random.Random(seed)
    k = r.choice([1, 2, 3, 9, 200])
    t = [r.randint(1, k) for _ in range(r.randint(1, 80))] + [0]
    order = sorted(range(len(t)), key=lambda i: t[i:])
    lcp = [0]
    for a, b in zip(order, order[1:], strict=False):
        n = 0
        while t[a + n] == t[b + n]:
            n += 1
        lcp.append(n)
    if seed % 2:
        monkeypatch.setattr(induced_sort, "GROUPS", 2)
    for fit, memory, block in ((None, 1 << 30, 1 << 20), (0, 64, 3), (2, 0, 5)):  # in memory, and recursive with everything on disk
        space = Workspace(memory)
        space.block = block
        for dtype in (np.uint8, np.uint16):
            sa, com = suffix_array(np.array(t, dtype), 1000, space, fit=fit)
            assert sa.tolist() == order and com.tolist() == lcp
        space.close()


@pytest.mark.parametrize("fit", [4, 50])
def test_names_are_dealt_through_disk(fit):
    r = random.Random(fit)
    unit = [r.randint(1, 3) for _ in range(40)]
    t = np.array([*(unit * 6), *(r.randint(1, 2) for _ in range(400)), *([1] * 50), 0], np.uint8)
    space = Workspace(0)
    space.block = 16
    small = induced_sort.classify(t, space)
    seeds = induced_sort.local_minima(small, space)
    names = induced_sort._Namer(t, small, seeds, 4, space)
    names.fit = fit
    names.run()
    ends = [*seeds[1:].tolist(), len(t) - 1]
    text = [[(int(t[k]), bool(small[k])) for k in range(a, b + 1)] for a, b in zip(seeds.tolist(), ends, strict=True)]
    text[-1] = text[-1][:1]
    assert names.rank.tolist() == [sum(x < y for x in text) for y in text] and names.distinct == len({tuple(x) for x in text})
    space.close()


def test_shard_beyond_memory():
    """A shard is sorted in a process whose own memory is far smaller than what the shard would take as arrays."""
    code = """
import random, resource, sys
import numpy as np
from utilseq.llm import induced_sort
from utilseq.llm.induced_sort import Workspace, suffix_array
r = np.random.default_rng(1)
n = 1_200_000
t = r.integers(1, 5, n, dtype=np.uint8)
t[n // 2 : n // 2 + 20_000] = t[:20_000]
t[-1] = 0
space = Workspace(4 << 20)
used = int(next(x for x in open('/proc/self/status') if x.startswith('VmData')).split()[1]) << 10
resource.setrlimit(resource.RLIMIT_DATA, (used + (40 << 20),) * 2)
sa, lcp = suffix_array(t, 100, space)
at = r.integers(1, n, 300)
for k in at.tolist():
    a, b = int(sa[k - 1]), int(sa[k])
    x, y = t[a : a + 100].tobytes(), t[b : b + 100].tobytes()
    common = next((i for i in range(min(len(x), len(y))) if x[i] != y[i]), min(len(x), len(y)))
    assert (x <= y) and common == lcp[k], (k, a, b, common, lcp[k])
more = next(k for k in range(99) if t[20_000 + k] != t[n // 2 + 20_000 + k])
assert int(np.sum(lcp >= 100)) == 20_000 + more - 99
space.close()
print('sorted')
"""
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))), timeout=300)
    assert out.stdout.strip() == "sorted", out.stderr[-2000:]


def removal_truth(rows, length):
    seen = Counter()
    raws = [(t or "").encode() for _, t in rows]
    for raw in raws:
        for k in range(len(raw) - length + 1):
            seen[raw[k : k + length]] += 1
    out = []
    for (i, _), raw in zip(rows, raws, strict=True):
        drop = np.zeros(len(raw) + 1, np.int64)
        for k in range(len(raw) - length + 1):
            if seen[raw[k : k + length]] > 1:
                drop[k : k + length] = 1
        flags = drop[: len(raw)]
        kept = bytes(b for b, d in zip(raw, flags, strict=True) if not d)
        out.append((i, len(raw), int(flags.sum()), int((np.diff(np.concatenate(([0], flags))) == 1).sum()), hashlib.sha256(kept).hexdigest()))
    return Counter(out)


@pytest.mark.parametrize("length,shard,way", [(400, 6 << 20, "plain"), (100, 20_000, "hot"), (100, 20_000, "shuffled")])
def test_substring_dedup(docs, odd, odd_rows, none, length, shard, way, monkeypatch):
    if way == "hot":
        monkeypatch.setattr(suffix_dedup, "HEAVY", 1 << 30)  # every repeated hash counts as hot
    if way == "shuffled":
        monkeypatch.setattr(suffix_dedup, "MAP_BITS", 1)
    cols = ("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256")
    assert bag(suffix_dedup.report(odd, length, shard), *cols) == removal_truth([r[:2] for r in odd_rows], length)
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    assert bag(suffix_dedup.report(docs, length, shard), *cols) == removal_truth(rows, length)
    if length == 400:
        assert suffix_dedup.report(none).count() == 0
        cut = suffix_dedup.remove(odd.withColumn("cut_rid", F.lit(1)).withColumn("rid", F.lit(2)))
        assert set(cut.columns) == {*odd.columns, "cut_rid", "rid"} and cut.count() == odd.count()


def test_repeated_passages(spark):
    r = random.Random(3)
    words = lambda n: " ".join("".join(r.choices("abcdefghijklmnop", k=r.randint(2, 9))) for _ in range(n))
    passage = words(70)
    rows = [(1, words(50) + " " + passage + " " + words(30)), (2, passage + " " + words(200)), (3, words(400)), (4, None), (5, words(5)), (6, words(300_000 // 6))]
    got = {x["doc_id"]: x["n_passages"] for x in suffix_dedup.report(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(passage) > 300 and got[1] > 0 and got[2] > 0 and [got[k] for k in (3, 4, 5, 6)] == [0] * 4


# ---- 10
def test_index_is_exact():
    r = random.Random(5)
    rows = []
    for k in range(700):
        ids = sorted(r.sample(range(60), r.randint(0, 8)))
        rows.append((k, r.randint(0, 1), np.array(ids, np.int32), np.array([r.randint(1, 4) for _ in ids], np.int32)))
    m = toxicity_knn.build(rows, np.array([r.uniform(0.5, 9) for _ in range(60)]))
    by = {e[0]: e for e in rows}
    dense = np.zeros((len(m.ids), 60))
    for k, i in enumerate(m.ids.tolist()):
        dense[k, by[i][2]] = m.weights(*by[i][2:])
    for e in [e for e in rows if len(e[2])][:200]:
        q = np.zeros(60)
        q[e[2]] = m.weights(*e[2:])
        cosine = dense @ q
        order = np.lexsort((np.arange(len(cosine)), -np.round(cosine, 12)))[: toxicity_knn.NEIGHBOURS]
        order = order[cosine[order] > 0]
        at, got = m.neighbours(e[2], m.weights(*e[2:]))
        assert at.tolist() == order.tolist() and np.allclose(got, cosine[order])


def plain_scores(docs, labels, fit_rows):
    """Scores by definition: dense vectors, all cosines, pooled votes. ``docs``: (doc_id, text); labels usable and unique."""
    tally = [Counter(re.findall(r"[^\W\d_]+", (t or "").lower())) for _, t in docs]
    text_of = {i: c for (i, _), c in zip(docs, tally, strict=True)}
    kept = {i: y for i, y in labels.items() if i in text_of}
    q, p = sum(not y for y in kept.values()), sum(kept.values())
    words = sorted(w for w, n in Counter(w for i in kept for w in text_of[i]).items() if n >= toxicity_knn.MIN_DF)
    df = {w: sum(w in c for c in tally) for w in words}
    a, rate = toxicity_knn.SMOOTH, p / (p + q)
    held = {w: [sum(w in text_of[i] for i, y in kept.items() if y == side) for side in (0, 1)] for w in words}
    heavy = {w: (math.log((len(docs) + 1) / (df[w] + 1)) + 1) * max(1.0, (held[w][1] + a * rate) / (held[w][0] + a * (1 - rate)) * q / p) for w in words}

    def unit(c):
        v = {w: (1 + math.log(c[w])) * heavy[w] for w in c if w in heavy}
        n = math.sqrt(sum(x * x for x in v.values()))
        return {w: x / n for w, x in v.items()}

    vecs = {i: unit(text_of[i]) for i in kept}
    blank = [y for i, y in kept.items() if not vecs[i]]
    empty = (sum(blank) + rate) / (len(blank) + 1)
    number = {w: k for k, w in enumerate(words)}
    raw = {i: {w: (1 + math.log(text_of[i][w])) * heavy[w] for w in vecs[i]} for i in kept}
    order = sorted((i for i in kept if vecs[i]), key=lambda i: (min((-x, number[w]) for w, x in raw[i].items())[1], i))

    def vote(v, skip=None):
        found = sorted(((-round(sum(x * vecs[i].get(w, 0) for w, x in v.items()), 12), k, i) for k, i in enumerate(order) if i != skip))[: toxicity_knn.NEIGHBOURS]
        found = [(-c, i) for c, _, i in found if c < 0]
        w = [c * c for c, _ in found]
        return (sum(x * kept[i] for x, (_, i) in zip(w, found, strict=True)) + 0.05 * rate) / (sum(w) + 0.05) if found else None

    own = [vote(vecs[i], i) for i in order]
    xs, ys = toxicity_knn.isotonic(np.array([empty if v is None else v for v in own]), np.array([kept[i] for i in order], float))
    out = []
    for (i, _), c in zip(docs, tally, strict=True):
        v = vote(unit(c)) if any(w in heavy for w in c) else None
        out.append((i, empty if v is None else float(np.interp(v, xs, ys))))
    return out


def test_scores_by_definition(spark):
    r = random.Random(11)
    vocab = ["w" + "".join(r.choices("abcdefgh", k=3)) for _ in range(120)]
    docs = [(i, " ".join(r.choices(vocab, k=r.randint(1, 25)) + (["awful"] if i % 5 == 0 else []))) for i in range(1, 260)] + [(300, None), (301, ""), (302, "unseen"), (303, "12 34")]
    labels = {i: int(i % 5 == 0) for i, _ in docs if i < 230 and zlib.crc32(str(i).encode()) % 4 != 2}
    given = spark.createDataFrame([*labels.items(), (400, 1), (250, None)], "doc_id bigint, toxic int")
    got = {x["doc_id"]: x for x in toxicity_knn.score(spark.createDataFrame(docs, "doc_id bigint, text string"), given).collect()}
    for i, want in plain_scores(docs, labels, 8000):
        assert abs(got[i]["score"] - want) < 1e-9 and got[i]["predicted"] == (want >= 0.3)
        assert got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2)
    assert all(got[i]["evidence"] for i in range(1, 260)) and got[302]["evidence"] == []


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity_knn.score(docs, labels)
    rows = got.join(labels, "doc_id").where("held_out").select("toxic", "score", "predicted").collect()
    pos, neg = [r["score"] for r in rows if r["toxic"]], [r["score"] for r in rows if not r["toxic"]]
    auc = np.mean([(np.array(neg) < p).mean() + (np.array(neg) == p).mean() / 2 for p in pos])
    hit = sum(r["predicted"] for r in rows if r["toxic"]) / len(pos)
    false = sum(r["predicted"] for r in rows if not r["toxic"]) / len(neg)
    print(auc, hit, false)
    assert auc > 0.95 and hit > 0.9 and false < 0.02 and all(0 <= r["score"] <= 1 for r in rows)
    assert got.count() == docs.count()


def test_toxicity_edges(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, None), (None, 1)], "doc_id bigint, toxic int")
    assert toxicity_knn.score(odd, labels).count() == odd.count()
    assert toxicity_knn.score(odd, labels.limit(0)).where("score > 0").count() == 0
    assert toxicity_knn.score(none, labels).count() == 0
    twice = odd.select("doc_id", "text").unionByName(odd.select("doc_id", "text"))
    scores = defaultdict(set)
    for x in toxicity_knn.score(twice.withColumn("ids", F.lit(1)).withColumn("label_id", F.lit(2)), labels).collect():
        scores[x["doc_id"]].add((x["score"], tuple(x["evidence"])))
    assert all(len(v) == 1 for k, v in scores.items() if k not in (None, 0))  # 0 and null name different texts
