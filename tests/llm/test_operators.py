"""The training-data operators against brute force, and on nulls, empty and long texts, ties, repeated rows and clashing columns."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from weft.llm import masked_lm, ordinal_toxicity, url_lists
from weft.llm.bayes_quality import posterior, quality
from weft.llm.bwt_dedup import merged, remove_repeats, symbols
from weft.llm.common import table
from weft.llm.components import connected_components
from weft.llm.decontaminate import Index, clean_documents, contaminated, normal, within
from weft.llm.kd_shards import kd_shards
from weft.llm.path_join import near_duplicate_classes
from weft.llm.scaled_sketch import containment, decode, edited_likeness, encode, fingerprints, merge as merge_sketches, sketch
from weft.llm.tier_packing import TIERS, Encoder, Packer, pack

SCHEMA = "doc_id long, text string, n long, rid string, node string, shard int"
BASE = " ".join(f"word{k} of{k % 7} some{k % 11}" for k in range(60))
LONG = " ".join(f"t{k * 7919 % 100003}" for k in range(30000))
ROWS = [
    (0, BASE), (1, BASE), (2, BASE.replace("word30", "other")), (3, None), (4, ""), (5, " \n\t"), (6, "two words"), (7, "two words"), (8, LONG),
    (9, LONG + " tail"), (10, "x" * 49), (11, "x" * 120), (None, BASE), (0, BASE), (13, "é" * 60 + BASE[:100]), (14, BASE.upper()),
]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, 7, "r", "n", 1) for i, t in ROWS], SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def shingle_set(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())


def classes(rows):
    sets = {i: shingle_set(t) for i, t in rows if i is not None}
    up = {i: i for i in sets}

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    holders = defaultdict(list)
    for i in sorted(sets):
        common = defaultdict(int)
        for x in sets[i]:
            for j in holders[x]:
                common[j] += 1
            holders[x].append(i)
        for j, c in common.items():
            if 100 * c >= 85 * (len(sets[i]) + len(sets[j]) - c):
                a, b = root(i), root(j)
                up[max(a, b)] = min(a, b)
    return sets, {i: root(i) for i in sets}


def test_near_duplicates(spark, sf, odd, empty):
    docs = table(spark, sf, "documents")
    for df in (docs, odd):
        rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
        sets, want = classes(rows)
        got = near_duplicate_classes(df).collect()
        assert len(got) == len(rows)
        for r in got:
            if r.doc_id is None:
                assert r.component_id is None and r.kept
            else:
                assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), want[r.doc_id], want[r.doc_id] == r.doc_id)
    assert near_duplicate_classes(empty).count() == 0


def test_near_duplicates_branching(spark):
    """Small leaves: nodes branch, stay large at the greatest depth, and meet in blocks."""
    rng = np.random.default_rng(1)
    base = [f"w{k}" for k in range(120)]
    rows = []
    for k in range(160):
        t = list(base)
        for p in rng.integers(0, 120, rng.integers(0, 4)):
            t[p] = f"x{rng.integers(0, 9)}"
        rows.append((k, " ".join(t)))
    _, want = classes(rows)
    got = near_duplicate_classes(spark.createDataFrame(rows, "doc_id long, text string"), trees=12, leaf=16, depth=3).collect()
    assert {r.doc_id: r.component_id for r in got} == want


def test_components(spark, tmp_path):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 300, (220, 2))] + [(k, k + 1) for k in range(400, 440)]
    up = {}

    def root(v):
        while up.setdefault(v, v) != v:
            v = up[v]
        return v

    for a, b in edges:
        a, b = root(a), root(b)
        up[max(a, b)] = min(a, b)
    got = {r.u: r.label for r in connected_components(spark.createDataFrame(edges, "u long, v long"), f"file://{tmp_path}").collect()}
    assert all(got.get(v, v) == root(v) for v in up)


def cut(rows, span=50):
    texts = [(i, (t or "").encode()) for i, t in rows]
    first = {}
    for i, b in texts:
        if i is not None:
            for k in range(len(b) - span + 1):
                x = b[k : k + span]
                first[x] = min(first.get(x, i), i)
    out = []
    for i, b in texts:
        gone = bytearray(len(b))
        if i is not None:
            for k in range(len(b) - span + 1):
                if first[b[k : k + span]] < i:
                    gone[k : k + span] = b"\1" * span
        runs = sum(1 for k in range(len(b)) if gone[k] and (not k or not gone[k - 1]))
        out.append((-1 if i is None else i, len(b), sum(gone), runs, hashlib.sha256(bytes(x for x, g in zip(b, gone) if not g)).hexdigest()))
    return sorted(out)


def test_repeats(spark, odd, empty):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    for df, hot in ((docs, 1 / 32), (docs, 0.0), (odd, 1 / 32)):
        rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
        got = sorted((-1 if r.doc_id is None else r.doc_id, *r[1:]) for r in remove_repeats(df, hot=hot).collect())
        assert got == cut(rows)
    assert remove_repeats(empty).count() == 0
    texts = {r.doc_id: r.text for r in remove_repeats(odd.where("doc_id in (8, 9, 3)"), texts=True, keep=("n",)).collect()}
    assert texts[3] is None and texts[8] == LONG and texts[9] == "" or texts[9].endswith("tail")


def test_merged_orders_equal_sorted_texts():
    """Merged transforms of shards give the order of all texts, and the bytes neighbours have in common."""
    rng = np.random.default_rng(3)
    data = rng.integers(97, 99, 4000).astype(np.uint8)
    for sizes, shards in ((np.full(3900, 50), 3), (rng.integers(0, 51, 3900), 7), (np.full(3900, 50), 1)):
        starts = rng.permutation(3900)
        sym = symbols(data, starts, sizes, 50)
        order, length = merged(np.array_split(sym, shards) + [sym[:0]])
        texts = [data[s : s + n].tobytes().ljust(56, b"\0") for s, n in zip(starts, sizes)]
        assert sorted(order.tolist()) == list(range(3900))
        ordered = [texts[k] for k in order]
        assert ordered == sorted(texts)
        for a, b, n in zip(ordered, ordered[1:], length[1:].tolist()):
            assert n == next((k for k in range(56) if a[k] != b[k]), 56)
    back = symbols(data, np.array([3, 10, 0]), np.array([2, 8, 1]), 17, -1)
    assert back.astype(">u8").tobytes() == b"".join(data[max(0, k - n + 1) : k + 1][::-1].tobytes().ljust(24, b"\0") for k, n in ((3, 2), (10, 8), (0, 1)))


def test_repeats_come_from_the_merge_alone(spark, sf, monkeypatch):
    """Without the merge, nothing goes but copies of whole texts; characters that a span cuts stay in the text."""
    from weft.llm import bwt_dedup

    docs = table(spark, "/root/testdata/sf0.001", "documents")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    first = {}
    for i, t in sorted(rows):
        first.setdefault(t, i)
    whole = {i for i, t in rows if first[t] < i and len(t.encode()) >= 50}
    gone = {i: n for i, _, n, _, _ in cut(rows)}
    assert sum(n for i, n in gone.items() if i not in whole) > 1000
    monkeypatch.setattr(bwt_dedup, "repeats", lambda doc, lo, hi, after, before, z: np.zeros((len(doc), z.more + 1), bool))
    assert {r.doc_id for r in remove_repeats(docs).where("n_removed > 0").collect()} == whole
    monkeypatch.undo()
    accents = spark.createDataFrame([(1, "é" * 40 + "abc"), (2, "x" + "é" * 40 + "q"), (3, "\u20ac" * 30)], "doc_id long, text string")
    left = {r.doc_id: (r.text, r.n_removed) for r in remove_repeats(accents, texts=True).collect()}
    assert left == {1: ("é" * 40 + "abc", 0), 2: ("xq", 80), 3: ("\u20ac" * 30, 0)}
    assert bwt_dedup.whole_characters("aéb".encode(), np.array([[0, 2]])).tolist() == [[0, 1]] and bwt_dedup.whole_characters("é".encode(), np.array([[1, 2]])).tolist() == []


def test_sharding(spark, sf, odd, empty):
    docs = table(spark, sf, "documents")
    for df in (docs, odd.select("doc_id", "text", F.col("n").alias("n_chars"), "rid")):
        rows = sorted((-1 if r.doc_id is None else r.doc_id, len((r.text or "").encode()) + 1, zlib.crc32((r.text or "").encode())) for r in df.collect())
        got = kd_shards(df).collect()
        assert sorted((-1 if r.doc_id is None else r.doc_id, r.size, r.text_crc32) for r in got) == rows
        slots = defaultdict(list)
        for r in got:
            slots[r.shard].append(r.slot)
        assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(slots) <= set(range(8))
    sizes = [r.w for r in kd_shards(docs).groupBy("shard").agg(F.sum("size").alias("w")).collect()]
    assert len(sizes) == 8 and max(sizes) < 1.1 * min(sizes)
    assert kd_shards(empty).count() == 0


def test_sketches(spark, sf, odd, empty):
    docs = table(spark, sf, "documents")
    rows = sorted(((r.doc_id, r.text) for r in docs.collect()), reverse=True)
    got = {r.doc_id: r for r in edited_likeness(docs).collect()}
    for k, (i, a) in enumerate(rows):
        b, n = rows[(k + 1) % len(rows)][1], len(a)
        edited = a[: n - n // 3] + b[: n // 3]
        g = got[i]
        assert (g.n_chars, g.edited_sha256, g.fingerprint, g.edited_fingerprint) == (n, hashlib.sha256(edited.encode()).hexdigest(), encode(sketch(a)), encode(sketch(edited)))
        assert g.near_next == containment(sketch(a), sketch(b)) and 0 <= g.near_edited <= 1
    assert len(edited_likeness(odd).collect()) == len(ROWS) and edited_likeness(empty).count() == 0
    same = defaultdict(set)
    for r in fingerprints(odd).collect():
        same[r.doc_id].add(r.fingerprint)
    assert same[0] == same[1] and same[6] == same[7] and same[3] == same[4] == {""}
    a, b = sketch(LONG), sketch(" ".join(LONG.split()[:15000]))
    assert containment(a, b) == 1.0 and abs(len(a) * 8 / 29996 - 1) < 0.1
    assert np.array_equal(merge_sketches(a, b), a) and np.array_equal(decode(encode(a)), a)


def test_packing(spark, sf, odd, empty):
    from weft import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    tool = Tokenizer.from_file(path)
    docs = table(spark, sf, "documents")
    rows = {r.doc_id: tool.encode(r.text, add_special_tokens=False).ids + [2] for r in docs.collect()}
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in pack(docs, path).collect():
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append((r.offset, r.length))
    for i, ids in rows.items():
        at = 0
        for p in sorted(pieces[i], key=lambda r: r.start):
            assert p.start == at and p.doc_tokens == len(ids) and p.ids_crc32 == zlib.crc32(np.array(ids[at : at + p.length], "<u4").tobytes())
            at += p.length
        assert at == len(ids)
    # step groups hold equal numbers of ids over all partitions, but for the last; a step is of one tier or two neighbours
    for tokens in (4096, 1 << 13):
        steps = defaultdict(int)
        for r in pack(docs.repartition(7, "doc_id"), path, step_tokens=tokens).collect():
            steps[r.step_group] += r.length
        assert sorted(steps) == list(range(len(steps))) and all(steps[k] == tokens for k in range(len(steps) - 1)) and 0 < steps[len(steps) - 1] <= tokens
        assert sum(steps.values()) == sum(map(len, rows.values()))
    for s in sequences.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 4096 and at & (at - 1) == 0  # no padding
    # leftovers of all partitions are packed together, in rounds: below the smallest tier, one sequence of a size at most
    from weft.llm import tier_packing

    whole = tier_packing.FAN
    try:
        for tier_packing.FAN in (64, 2):
            small = pack(docs.repartition(7, "doc_id"), path).where("offset = 0 and tier < 512").groupBy("tier").count().collect()
            assert all(r["count"] == 1 for r in small)
    finally:
        tier_packing.FAN = whole
    assert sum(r.length for r in pack(odd, path).where("doc_id in (3, 4, 5)").collect()) == 3 and pack(empty, path).count() == 0
    texts = ["", "a<|endoftext|>b", "x́ ́y it's 'Ll 12 3\x0b4\x0c5\x1c6 \x85 7", "İstanbul ǅ ẞ ﬁ", "Ab,cd!! 99&&& <b>"]
    assert Encoder(path).by_runs
    assert [np.frombuffer(x, np.uint32).tolist() for x in Encoder(path)(texts)] == [tool.encode(t, add_special_tokens=False).ids for t in texts]
    assert [np.frombuffer(x, np.uint32).tolist() for x in Encoder(path, 3)(texts)] == [tool.encode(t, add_special_tokens=False).ids for t in texts]
    packer = Packer(TIERS, 1 << 14)
    for k, n in enumerate(np.random.default_rng(0).integers(1, 9000, 200).tolist()):
        packer.add(k, np.arange(n, dtype="<u4"))
    packer.close()
    assert packer.held == 0


def test_decontamination(spark, sf, odd, empty):
    docs, items = table(spark, sf, "documents"), table(spark, sf, "benchmark")
    wanted = [(r.item_id, normal(r.text)) for r in items.collect()]
    got = {r.doc_id: set(r.item_ids) for r in contaminated(docs, items).collect()}
    for r in docs.collect():
        t = normal(r.text)
        assert got[r.doc_id] >= {i for i, x in wanted if x in t}
        assert (r.doc_id in {d for d, v in got.items() if v}) == any(w in t for _, x in wanted for w in (x[k : k + min(80, len(x))] for k in range(0, max(1, len(x) - 79), 20)))
    item = wanted[0][1].decode()
    for edits, hit in ((0, True), (4, True), (40, False)):
        x = list(item[:80])
        for k in range(edits):
            x[(k * 19) % 80] = "#" if k % 2 else ""
        df = spark.createDataFrame([(1, BASE + " " + "".join(x) + " " + BASE)], "doc_id long, text string")
        assert contaminated(df, items).first().contaminated is hit
    assert len(contaminated(odd, items).collect()) == len(ROWS) and contaminated(empty, items).count() == 0
    assert contaminated(odd, items.where("false")).where("contaminated").count() == 0
    assert clean_documents(docs, items).count() == sum(not v for v in got.values())


def test_edit_bound_and_filter():
    def distance(p, t):
        last = [0] * (len(t) + 1)
        for i in range(len(p)):
            row = [i + 1]
            for j in range(len(t)):
                row.append(min(last[j] + (p[i] != t[j]), last[j + 1] + 1, row[j] + 1))
            last = row
        return min(last)

    rng = np.random.default_rng(4)
    for _ in range(300):
        p, t = (bytes(rng.integers(97, 100, n).tolist()) for n in rng.integers(1, 14, 2))
        for budget in range(4):
            d = distance(p, t)
            assert within(p, t, budget) == (d if d <= budget else None)
    index = Index([(1, b"abcdefghij" * 9)], 80, 6)
    assert index.least(90) == 11 and index.allowed(40) == 3


def test_toxicity(spark, sf, odd, empty):
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents"), table(spark, "/root/testdata/sf0.1", "labels")
    model = ordinal_toxicity.train(docs, labels.where("doc_id % 4 != 0"))
    assert np.all(np.diff(model.thresholds) > 0)
    scored = ordinal_toxicity.score(docs, model).withColumnRenamed("toxic", "said")
    got = scored.join(labels.where("doc_id % 4 = 0"), "doc_id").withColumnRenamed("toxic", "true").toPandas()
    hit = (got.said & (got.true == 1)).sum() / (got.true == 1).sum()
    false = (got.said & (got.true == 0)).sum() / (got.true == 0).sum()
    assert hit > 0.85 and false < 0.03
    assert got.severity.between(0, 1).all() and len(model.thresholds) == 1  # labels of 0 and 1 tell one step
    assert ordinal_toxicity.score(odd, model).count() == len(ROWS) and ordinal_toxicity.score(empty, model).count() == 0
    none = ordinal_toxicity.train(odd.select("doc_id", "text"), labels.where("false"))
    assert ordinal_toxicity.score(odd, none).where("toxic").count() == 0


def test_severity_of_several_grades(spark):
    """Likelihood and gradient by brute force, and the expected grade of made-up texts with words of four grades."""
    rng = np.random.default_rng(14)
    n, many, steps = 60, 7, 3
    row, feature = np.nonzero(rng.random((n, many)) < 0.4)
    grade = rng.integers(0, steps + 1, n)
    params = rng.normal(0, 0.7, many + steps)
    value, grad = ordinal_toxicity.likelihood(params, feature, row, grade, steps, 0.01)
    thresholds = [params[many]]
    for x in params[many + 1 :]:
        thresholds.append(thresholds[-1] + np.exp(x))
    total = 0.0
    for i in range(n):
        score = sum(params[f] for f, r in zip(feature, row) if r == i)
        above = [1.0] + [1 / (1 + np.exp(-(score - t))) for t in thresholds] + [0.0]
        total += np.log(above[grade[i]] - above[grade[i] + 1])
    assert np.isclose(value, total / n - 0.005 * (params[:many] ** 2).sum())
    for k in range(len(params)):
        step = np.zeros(len(params))
        step[k] = 1e-6
        slope = (ordinal_toxicity.likelihood(params + step, feature, row, grade, steps, 0.01)[0] - ordinal_toxicity.likelihood(params - step, feature, row, grade, steps, 0.01)[0]) / 2e-6
        assert np.isclose(grad[k], slope, atol=1e-6)
    words = ["mild", "harsh", "vile"]
    rows, labels = [], []
    for k in range(900):
        g = k % 4
        said = [f"w{chr(97 + int(x))}" for x in rng.integers(0, 20, 12)] + words[:g]
        rows.append((k, " ".join(rng.permutation(said).tolist())))
        labels += [(k, (0, 1, 2, 5)[g])] * (1 + k % 2)
    docs, graded = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, severity int")
    model = ordinal_toxicity.train(docs, graded, grade="severity")
    assert len(model.thresholds) == 3 and np.all(np.diff(model.thresholds) > 0) and model.levels.tolist() == [0, 1, 2, 5]
    got = {r.doc_id: r.severity for r in ordinal_toxicity.score(docs, model).collect()}
    means = [np.mean([got[k] for k in range(900) if k % 4 == g]) for g in range(4)]
    assert means[0] < 0.4 < means[1] < 1.6 < means[2] < 3 < means[3] <= 5


def test_quality(spark, sf, odd, empty):
    docs, labels = table(spark, "/root/testdata/sf0.1", "documents"), table(spark, "/root/testdata/sf0.1", "labels")
    got = quality(docs, labels.where("doc_id % 2 = 0")).join(labels.where("doc_id % 2 = 1"), "doc_id").toPandas()
    assert (got.keep == (got.quality == 1)).mean() > 0.97 and got.keep[got.quality == 1].mean() > 0.99
    few = odd.select("doc_id", "text", F.lit(None).cast("string").alias("source"), F.lit("en").alias("lang"), F.lit(1).alias("p"))
    assert quality(few, labels).count() == len(ROWS)
    assert quality(empty.select("doc_id", "text", F.col("rid").alias("source"), F.col("node").alias("lang")), labels).count() == 0


def test_site_means_shrink(spark):
    rows = [(k, "big", "a", 2.0, 0.88) for k in range(50)] + [(100, "tiny", "a", -2.0, 0.12)] + [(200 + k, "bad", "a", -2.0, 0.12) for k in range(50)]
    got = {r.host: r for r in posterior(spark.createDataFrame(rows, "doc_id long, host string, path string, evidence double, p double")).collect()}
    assert got["bad"].site_p < got["tiny"].site_p < got["big"].site_p and got["tiny"].site_p > 0.12


def posterior_by_hand(rows):
    """The posterior of (key, host, path, evidence, p), each document judged by sums over the others, one by one."""
    mu = sum(r[4] for r in rows) / len(rows)
    hosts, paths = defaultdict(list), defaultdict(list)
    for r in rows:
        hosts[r[1]].append(r[4])
        paths[r[1], r[2]].append(r[4])

    def strength(groups):
        groups = [(g, c) for g, c in groups if len(g) > 1]
        if not groups:
            return 1e6
        n, v = sum(len(g) for g, _ in groups), max(sum(c * (1 - c) for _, c in groups) / len(groups), 1e-6)
        ss = sum(len(g) * (sum(g) / len(g) - c) ** 2 for g, c in groups)
        return min(max(v / max((ss - len(groups) * v) / n, 1e-6) - 1, 1.0), 1e6)

    a = strength([(g, mu) for g in hosts.values()])
    b = strength([(g, (sum(hosts[h]) + a * mu) / (len(hosts[h]) + a)) for (h, _), g in paths.items()])
    out = {}
    for k, (key, h, q, e, _) in enumerate(rows):
        others = [r for j, r in enumerate(rows) if j != k and r[1] == h]
        site = (sum(r[4] for r in others) + a * mu) / (len(others) + a)
        others = [r for r in others if r[2] == q]
        path = (sum(r[4] for r in others) + b * site) / (len(others) + b)
        logit = lambda x: np.log(min(max(x, 1e-6), 1 - 1e-6) / (1 - min(max(x, 1e-6), 1 - 1e-6)))
        out[key] = (site, path, 1 / (1 + np.exp(-(e + logit(path) - logit(mu)))))
    return out


def test_posterior_by_hand(spark):
    rng = np.random.default_rng(12)
    rows = []
    for k in range(240):
        h, q = f"h{int(rng.integers(0, 9)) if k % 3 else 0}", f"p{int(rng.integers(0, 4))}"
        e = float(rng.normal(1.5 - 0.4 * int(h[1:]), 2))
        rows.append((k, h, q, e, float(1 / (1 + np.exp(-e)))))
    rows.append((999, "alone", "p", -0.5, 0.3775))
    got = {r.doc_id: r for r in posterior(spark.createDataFrame(rows, "doc_id long, host string, path string, evidence double, p double")).collect()}
    want = posterior_by_hand(rows)
    assert len(got) == len(rows)
    for k, w in want.items():
        assert np.allclose((got[k].site_p, got[k].path_p, got[k].posterior), w, atol=1e-9) and got[k].keep == (w[2] >= 0.5)
    assert np.isclose(got[999].posterior, 1 / (1 + np.exp(0.5)), atol=1e-6)  # alone on its site: its own evidence only, once


def test_url_lists(spark, sf):
    import duckdb

    pages = spark.createDataFrame([(1, "https://User@a.B.example.com:80/p/q", 10), (2, "http://c.example.com/x", 10), (3, None, 10), (4, "not a url", 10), (1, "https://User@a.B.example.com:80/p/q", 10), (5, "http://c.example.com/ok", 30)], "page_id long, url string, d int").withColumn("fetched", F.expr("date_add(date '2024-01-01', d)"))
    entries = spark.createDataFrame([("spam", "b.example.com", 5, True), ("spam", "b.example.com", 20, False), ("bad", "example.com", 25, True), ("allow", "c.example.com/ok", 1, True), ("spam", "c.example.com", 10, True), ("spam", "c.example.com", 10, False)], "list string, pattern string, d int, active boolean").withColumn("day", F.expr("date_add(date '2024-01-01', d)"))
    got = sorted((r.page_id, r.blocked, r.lists) for r in url_lists.judge(pages, entries).collect())
    assert got == [(1, True, "spam"), (1, True, "spam"), (2, False, ""), (3, False, ""), (4, False, ""), (5, False, "bad")]
    assert url_lists.judge(pages.where("false"), entries).count() == 0 and url_lists.judge(pages, entries.where("false")).where("blocked").count() == 0
    c = duckdb.connect()
    c.execute(f"create view pages as select * from '{sf}/pages.parquet'")
    p = table(spark, sf, "pages")
    mine = url_lists.judge(url_lists.with_fetch_day(p), url_lists.derived_entries(p)).select("page_id", "url", "fetched", "blocked", "lists").collect()
    theirs = c.execute(f"select page_id, url, fetched, blocked, lists from ({url_lists.SQL})").fetchall()
    assert sorted(map(str, map(tuple, mine))) == sorted(map(str, theirs)) and any(r.blocked for r in mine)


def test_masked_scores(spark, sf, odd, empty):
    docs = table(spark, sf, "documents")
    got = {r.doc_id: r for r in masked_lm.pseudo_likelihood(docs, one_in=1).collect()}
    n = sum(r.n_tokens for r in got.values())
    mean = sum(r.log_likelihood for r in got.values()) / n
    counts = np.zeros(masked_lm.VOCAB)
    number, size = masked_lm.vocabulary(docs.select("text"))
    assert size == sum(len(re.findall(r"[^\x20\x09-\x0D]+", r.text)) for r in docs.collect())
    for r in docs.collect():
        data = np.frombuffer(r.text.encode(), np.uint8)
        t, c = masked_lm.tokens(data, np.array([0, len(data)]), number)
        counts += np.bincount(t, minlength=masked_lm.VOCAB)
        assert got[r.doc_id].n_tokens == c[0]
    p = counts[counts > 0] / n
    assert mean > (p * np.log(p)).sum()  # better than the words' own frequencies
    # brute force of one text
    net = masked_lm.Network(masked_lm.Network.start())
    t = np.array([3, 5, 3, 900, 17], np.int32)
    c = net.contexts(t, np.array([5]))
    v = masked_lm.VOCAB
    assert c.T.tolist() == [[v, v, 5, 3], [v, 3, 3, 900], [3, 5, 900, 17], [5, 3, 17, v], [3, 900, v, v]]
    every = np.stack([net.log_probs(np.full(5, v, np.int32), c) for v in range(masked_lm.VOCAB)])
    assert np.allclose(np.exp(every).sum(axis=0), 1, atol=1e-4)
    rows = {r.doc_id: r for r in masked_lm.pseudo_likelihood(odd, one_in=1).collect()}
    assert rows[3].n_tokens == 0 and rows[3].mean_log_likelihood is None and masked_lm.pseudo_likelihood(empty).count() == 0


def test_masked_scores_by_hand_whatever_the_splits(spark, sf, tmp_path, monkeypatch):
    """One model and equal scores for any order and split of the rows, and the score of some texts word by word."""
    monkeypatch.setattr(masked_lm, "SHARD_WORDS", 20_000)
    docs = table(spark, sf, "documents").where("doc_id < 150").select("doc_id", "text")
    first = {r.doc_id: r.log_likelihood for r in masked_lm.pseudo_likelihood(docs.coalesce(1)).collect()}
    second = {r.doc_id: r.log_likelihood for r in masked_lm.pseudo_likelihood(docs.repartition(5, F.rand(3))).collect()}
    assert first == second
    where = f"file://{tmp_path}"
    number, size = masked_lm.vocabulary(docs.select("text"), where)
    shards = masked_lm.numbered_shards(docs, number, size, where)
    assert shards.where("shard >= 0").select("shard").distinct().count() == -(-size // 20_000) > 1
    lengths = [n for r in shards.where("shard >= 0").collect() for n in np.frombuffer(r.lengths, "<i4")]
    assert sum(lengths) == size and len(lengths) == docs.where("trim(text) != ''").count()
    net, spelt = masked_lm.Network(masked_lm.train(shards)), masked_lm.spelling(shards)
    clusters, end = masked_lm.CLUSTERS, masked_lm.VOCAB
    for r in docs.where("doc_id in (3, 40, 77)").collect():
        said = re.findall(rb"[^\x20\x09-\x0D]+", r.text.encode().lower() if r.text.isascii() else re.sub(rb"[A-Z]", lambda m: m[0].lower(), r.text.encode()))
        t = []
        for w in said:
            data = np.frombuffer(w, np.uint8)
            t.append(int(masked_lm.listed(data, np.array([0, len(data)]), number)[0][0]))
        total = 0.0
        for k, x in enumerate(t):
            near = [t[k + p] if 0 <= k + p < len(t) else end for p in masked_lm.PLACES]
            h = np.tanh(sum(net.near[i][y].astype(float) for i, y in enumerate(near)))
            top, leaf = h @ net.top + net.top_bias, h @ net.leaf[x % clusters] + net.leaf_bias[x % clusters]
            total += top[x % clusters] - np.log(np.exp(top).sum()) + leaf[x // clusters] - np.log(np.exp(leaf).sum())
            if x == masked_lm.MARK:
                total += sum(spelt[a, b] for a, b in zip([256, *said[k]], [*said[k], 256]))
        assert np.isclose(total, first[r.doc_id], rtol=1e-4)


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = table(spark, sf, "documents")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality", "near_duplicates", "repeated_passages", "decontamination", "packing"]
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before, kept = kept, stage(spark, kept, sf).cache()
        assert kept.columns == list(corpus_pipeline.COLUMNS) and kept.count() <= before.count()
        rows = {r.doc_id: r.text for r in before.collect()}
        left = {r.doc_id: r.text for r in kept.collect()}
        if name == "near_duplicates":
            _, want = classes(rows.items())
            assert set(left) == {i for i in rows if want[i] == i}
        if name == "repeated_passages":
            want = {i: n for i, _, n, _, _ in cut(sorted(rows.items()))}
            assert all(len(rows[i].encode()) - len(t.encode()) in range(want[i] - 6, want[i] + 1) for i, t in left.items())
        if name == "decontamination":
            items = [normal(r.text) for r in table(spark, sf, "benchmark").collect()]
            assert not any(x in normal(t) for t in left.values() for x in items)
    pieces = corpus_pipeline.pack_sequences(spark, kept, sf)
    assert pieces.select("doc_id").distinct().count() == kept.count()
