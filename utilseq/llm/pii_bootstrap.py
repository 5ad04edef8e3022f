"""Personal data: fixed base patterns, and bootstrapped contextual extraction on top.

Base spans (email, ip, card, phone) are seeds. The two words before, around or after a seed make lexical patterns; those
that enough different seeds stand in are candidates if seeds are no small share of all that stands in them, which one
pass over the texts counts. Every text is then searched for them, and whatever word stands in such a place, with digits
or without, is an instance. Pattern and instance score each other over the graph of their
occurrences, for a fixed number of rounds, as Spark aggregations: a pattern's score is the smoothed share of trusted
instances among its own, an instance's the noisy-or over its patterns. Patterns of high score name the unknown instances
they hold. Base spans always stay; a discovered span never overlaps one.

Positions are code points, end exclusive. Null texts are empty and have no spans; repeated rows each give a result; ties
between kinds go to the one listed first; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left, bisect_right
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from utilseq.llm.common import BROADCAST_BYTES, small, with_row_key
from utilseq.session import cut, written

KINDS = ("email", "ip", "card", "phone")
LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
AT = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT = re.compile("[0-9]")
WORD = re.compile(r"\S+")
EDGE = ".,;:!?\"'()[]{}"
ROUNDS, MIN_SCORE, MIN_SEEDS, SMOOTH = 3, 0.7, 3, 2.0
#: Of ten occurrences of a pattern, so many must be seeds before its other instances are looked at.
MIN_SHARE = 1
FOUND = "rid bigint, doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, base string, near array<struct<instance:string,patterns:array<string>>>"


def luhn(digits: str) -> bool:
    total = 0
    for k, ch in enumerate(reversed(digits)):
        d = int(ch) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


def _emails(text: str) -> list[tuple[int, int]]:
    """Leftmost matches in linear time: the local part ends at the at-sign, so it starts where its run does."""
    out, at, done = [], text.find("@"), 0
    while at >= 0:
        lo = at
        while lo > done and text[lo - 1] in LOCAL:
            lo -= 1
        m = AT.match(text, at) if lo < at else None
        if m:
            out.append((lo, m.end()))
            done = m.end()
        at = text.find("@", max(at + 1, done))
    return out


def _digit_runs(text: str, pattern: re.Pattern, ok) -> list[tuple[int, int]]:
    return [m.span() for m in pattern.finditer(text) if ok(m)]


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """Base spans (start, end, kind) by start, then kind as listed."""
    out = [(a, b, "email") for a, b in _emails(text)] if "@" in text else []
    if DIGIT.search(text):
        out += [(a, b, "ip") for a, b in _digit_runs(text, IP, lambda m: all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or 0) <= 255 for x in m.group().split(".")))]
        digits = lambda m: [c for c in m.group() if "0" <= c <= "9"]
        out += [(a, b, "card") for a, b in _digit_runs(text, CARD, lambda m: 12 <= len(digits(m)) <= 19 and luhn("".join(digits(m))))]
        if "+" in text:
            out += [(a, b, "phone") for a, b in _digit_runs(text, PHONE, lambda m: 9 <= len(digits(m)) <= 15)]
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


def joined(spans) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in spans)


def _short(text: str, size: int) -> str:
    """The text itself, or a digest of it where it is longer than ``size``: different texts stay different."""
    return text if len(text) <= size else "#" + hashlib.md5(text.encode(), usedforsecurity=False).hexdigest()


def _instance(text: str) -> str:
    return _short(re.sub(r"[\s().-]", "", text.lower()), 200)


def _norm(word: str) -> str:
    return _short(DIGIT.sub("0", word.lower()).strip(EDGE), 40)


class _Words:
    """Words of a text with their normal forms, and, when asked for, their places."""

    def __init__(self, text: str):
        self.text, self.places = text, None
        low = text.lower()
        if len(low) != len(text):  # a letter whose lower case is longer may not move others
            low = " ".join([w.lower() for w in text.split()])
        words = DIGIT.sub("0", low).split()
        self.norm = [w if len(w) <= 40 else _short(w, 40) for w in (w.strip(EDGE) for w in words)]

    def spans(self) -> tuple[list[int], list[int]]:
        """Starts and ends of the words."""
        if self.places is None:
            found = [m.span() for m in WORD.finditer(self.text)]
            self.places = [a for a, _ in found], [b for _, b in found]
        return self.places

    def hits(self, known) -> dict[int, list[str]]:
        """Per word number the ``known`` patterns (sets of pairs before, around, after; None: all) that it stands in."""
        n, out = self.norm, {}
        for side, pairs, first in (("l", zip(n, n[1:], strict=False), 2), ("m", zip(n, n[2:], strict=False), 1), ("r", zip(n[1:], n[2:], strict=False), 0)):
            want = None if known is None else known[side]
            if known is not None and not want:
                continue
            for i, p in [(i, p) for i, p in enumerate(pairs, first) if want is None or p in want]:
                if i < len(n):
                    out.setdefault(i, []).append(f"{side} {p[0]} {p[1]}")
        return out

    def around(self, a: int, b: int) -> tuple[list[str], list[str]]:
        """The two words before and after a span; a word that reaches into it is cut."""
        starts, stops = self.spans()
        k, out = bisect_left(starts, a), ([], [])
        for i in range(max(0, k - 2), k):
            out[0].append(self.norm[i] if stops[i] <= a else _norm(self.text[starts[i] : a]))
        k = bisect_right(stops, b)
        for i in range(k, min(k + 2, len(starts))):
            out[1].append(self.norm[i] if starts[i] >= b else _norm(self.text[b : stops[i]]))
        return out


def _patterns(left: list[str], right: list[str]) -> list[tuple[str, str, str]]:
    """Where the words stand: both before (l), around (m) or both after (r) the place."""
    out = []
    if len(left) == 2:
        out.append(("l", *left))
    if left and right:
        out.append(("m", left[-1], right[0]))
    if len(right) == 2:
        out.append(("r", *right))
    return out


def seed_contexts(text: str, spans) -> list[dict]:
    """Each base span with its patterns."""
    if not spans:
        return []
    words = _Words(text)
    return [{"instance": k + ":" + _instance(text[a:b]), "patterns": [" ".join(p) for p in _patterns(*words.around(a, b))]} for a, b, k in spans]


def _free(words: _Words, spans, known) -> list[tuple[int, list[str]]]:
    """(word number, patterns) of words that stand in ``known`` patterns and touch no base span."""
    found = words.hits(known)
    if not found or not spans:
        return sorted(found.items())
    taken: list[list[int]] = []  # merged, so one look tells
    for a, b, _ in spans:
        if taken and a <= taken[-1][1]:
            taken[-1][1] = max(taken[-1][1], b)
        else:
            taken.append([a, b])
    starts, out = [x for x, _ in taken], []
    for i, patterns in sorted(found.items()):
        k = bisect_left(starts, words.spans()[1][i]) - 1
        if k < 0 or taken[k][1] <= words.spans()[0][i]:
            out.append((i, patterns))
    return out


def contexts(text: str, spans, known) -> list[dict]:
    """Occurrences of ``known`` patterns (sets of pairs by side; None: all): base spans with their kind, other words
    without one."""
    words, out = _Words(text), []
    for a, b, k in spans:
        found = [" ".join(p) for p in _patterns(*words.around(a, b)) if known is None or p[1:] in known[p[0]]]
        if found:
            out.append({"start": a, "stop": b, "kind": k, "instance": k + ":" + _instance(text[a:b]), "patterns": found})
    for i, found in _free(words, spans, known):
        a, b = words.spans()[0][i], words.spans()[1][i]
        while a < b and text[a] in "\"'([{<":
            a += 1
        while b > a and text[b - 1] in ".,;:!?\"')]}>":
            b -= 1
        if a < b:
            out.append({"start": a, "stop": b, "kind": None, "instance": "?:" + _instance(text[a:b]), "patterns": found})
    return out


def scan(keyed: DataFrame) -> DataFrame:
    """Base results and the seeds' contexts per row (rid, doc_id, text), in one read of the texts."""

    def run(batches):
        for b in batches:
            rows = []
            for rid, i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                spans = base_spans(t)
                text = joined(spans)
                rows.append((rid, i, *[sum(s[2] == k for s in spans) for k in KINDS], hashlib.sha256(text.encode()).hexdigest(), text, seed_contexts(t, spans)))
            cols = list(zip(*rows, strict=True)) or [()] * 9
            kinds = [pa.int64()] * 6 + [pa.string(), pa.string(), pa.list_(pa.struct([("instance", pa.string()), ("patterns", pa.list_(pa.string()))]))]
            names = ["rid", "doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "base", "near"]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=names)

    return written(keyed.mapInArrow(run, FOUND), "pii")


def _sides(patterns) -> dict[str, set]:
    out = {"l": set(), "m": set(), "r": set()}
    for p in patterns:
        side, a, b = p.split(" ")
        out[side].add((a, b))
    return out


def occurrences(keyed: DataFrame, candidates: DataFrame) -> DataFrame:
    """(rid, start, stop, kind, instance, pattern) of every place in the texts where a candidate pattern holds.

    ``candidates``: (pattern, n), n times seeds stand in it. A pass over the texts counts the words that do, a task sending
    one row per pattern; candidates with too small a share of seeds are left. The others are searched for where the texts
    are read. Beyond the broadcast limit, every word's patterns are written out and meet the candidates by shuffle.
    """
    sc = keyed.sparkSession.sparkContext
    size = candidates.agg(F.sum(F.length("pattern") + 200)).first()[0] or 0
    enough = F.col("n") * 10 >= MIN_SHARE * (F.col("n") + F.coalesce("others", F.lit(0)))

    def place(known):
        def run(batches):
            sets = known and known.value
            for b in batches:
                rows = [(rid, x["start"], x["stop"], x["kind"], x["instance"], x["patterns"]) for rid, t in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), strict=True) for x in contexts(t, base_spans(t), sets)]
                cols = list(zip(*rows, strict=True)) or [()] * 6
                kinds = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.string(), pa.list_(pa.string())]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["rid", "start", "stop", "kind", "instance", "patterns"])

        rows = keyed.mapInArrow(run, "rid bigint, start int, stop int, kind string, instance string, patterns array<string>")
        return rows.select("rid", "start", "stop", "kind", "instance", F.explode("patterns").alias("pattern"))

    if size > BROADCAST_BYTES:
        flat = written(place(None).join(candidates.select("pattern"), "pattern", "left_semi"), "pii-occurrences")
        others = flat.where("kind is null").groupBy("pattern").agg(F.count("*").alias("others"))
        kept = candidates.join(others, "pattern", "left").where(enough)
        return flat.join(kept.select("pattern"), "pattern", "left_semi")
    known = sc.broadcast(_sides(r["pattern"] for r in candidates.select("pattern").collect()))

    def count(batches):
        sums: Counter = Counter()
        for b in batches:
            for t in b.column(2).to_pylist():
                words = _Words(t)
                if words.hits(known.value):
                    sums.update(p for _, found in _free(words, base_spans(t), known.value) for p in found)
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.string()), pa.array(list(sums.values()), pa.int64())], names=["pattern", "others"])

    others = keyed.mapInArrow(count, "pattern string, others bigint").groupBy("pattern").agg(F.sum("others").alias("others"))
    kept = candidates.join(others, "pattern", "left").where(enough).select("pattern").collect()
    return written(place(sc.broadcast(_sides(r["pattern"] for r in kept))), "pii-occurrences")


def score_patterns(near: DataFrame, rounds: int = ROUNDS, min_score: float = MIN_SCORE, min_seeds: int = MIN_SEEDS) -> DataFrame:
    """(pattern, kind, score) of trusted patterns, from occurrences (instance, kind, pattern).

    Occurrences combine into edges before anything else, so a pattern or instance with a third of all rows is one node
    whose sums arrive pre-aggregated. Every round is cut in the shared folder.
    """
    edges = cut(near.groupBy("pattern", "instance").agg(F.max("kind").alias("kind"), F.count("*").cast("double").alias("n")))
    trust = edges.select("instance", F.when(F.col("kind").isNotNull(), 1.0).otherwise(0.0).alias("trust")).groupBy("instance").agg(F.max("trust").alias("trust"))
    patterns = None
    for _ in range(rounds):
        good = edges.join(trust, "instance")
        weight = F.least("n", F.lit(3.0))
        patterns = cut(good.groupBy("pattern").agg((F.sum(weight * F.col("trust")) / (F.sum(weight) + SMOOTH)).alias("score")))
        doubt = F.exp(F.sum(F.log(1 - F.least("score", F.lit(0.999)))))
        inferred = edges.join(patterns, "pattern").groupBy("instance").agg((1 - doubt).alias("inferred"), F.max("kind").alias("kind"))
        trust = cut(inferred.select("instance", F.when(F.col("kind").isNotNull(), 1.0).otherwise(F.col("inferred")).alias("trust")))
    seeds = edges.where("kind is not null").groupBy("pattern", "kind").agg(F.countDistinct("instance").alias("seeds"))
    rank = F.struct("seeds", (-F.array_position(F.array(*[F.lit(k) for k in KINDS]), F.col("kind"))).alias("order"), "kind")
    best = seeds.groupBy("pattern").agg(F.sum("seeds").alias("all"), F.max(rank).alias("best"))
    return best.where(F.col("all") >= min_seeds).join(patterns, "pattern").where(F.col("score") >= min_score).select("pattern", F.col("best.kind").alias("kind"), "score")


def extract(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_discovered) for every row."""
    keyed = with_row_key(docs, F.col("doc_id").cast("bigint").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    found = scan(keyed)
    seeds = found.select(F.explode("near").alias("x")).select("x.instance", F.explode("x.patterns").alias("pattern"))
    candidates = cut(seeds.groupBy("pattern").agg(F.countDistinct("instance").alias("seeds"), F.count("*").alias("n")).where(F.col("seeds") >= MIN_SEEDS).select("pattern", "n"))
    flat = occurrences(keyed, candidates)
    trusted = cut(score_patterns(flat.select("instance", "kind", "pattern")))
    named = flat.where("kind is null").drop("kind").join(small(trusted, F.length("pattern") + 64), "pattern")
    each = named.groupBy("rid", "start", "stop").agg(F.max(F.struct("score", "kind")).alias("x")).select("rid", "start", "stop", F.col("x.kind").alias("kind"))
    extra = each.groupBy("rid").agg(F.collect_list(F.struct("start", "stop", "kind")).alias("extra"))
    order = F.array(*[F.lit(k) for k in KINDS])
    parts = F.when(F.col("base") == "", F.array().cast("array<string>")).otherwise(F.split("base", ","))
    base = F.transform(parts, lambda p: F.struct(F.split(p, ":")[1].cast("int").alias("start"), F.array_position(order, F.split(p, ":")[0]).cast("int").alias("k"), p.alias("text")))
    more = F.transform("extra", lambda x: F.struct(x["start"].alias("start"), F.array_position(order, x["kind"]).cast("int").alias("k"), F.concat_ws(":", x["kind"], x["start"].cast("string"), x["stop"].cast("string")).alias("text")))
    every = F.array_sort(F.concat(base, F.coalesce(more, F.array().cast("array<struct<start:int,k:int,text:string>>"))))
    spans = F.array_join(F.transform(every, lambda x: x["text"]), ",")
    out = found.join(small(cut(extra), F.size("extra") * 48 + 64), "rid", "left")
    return out.select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", spans.alias("spans"), F.coalesce(F.size("extra"), F.lit(0)).cast("bigint").alias("n_discovered"))
