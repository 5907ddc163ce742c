"""Cases in which an operator once did less than its whole job."""

import math
from collections import Counter

import numpy as np

from weft.llm import decontaminate, masked_lm
from weft.llm.decontaminate import Index, clean_documents, contaminated


def test_unlisted_words_have_scores_of_their_own(spark):
    """Two texts that differ in one rare word only: before, both were runs of one shared number."""
    common = [f"w{k}" for k in range(masked_lm.VOCAB)]
    rows = [(k, " ".join(common)) for k in range(3)] + [(10, "w1 w2 banana w3"), (11, "w1 w2 bandana w3"), (12, "w1 w2 xq#7 w3")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    number, _ = masked_lm.vocabulary(df.select("text"))
    seen = set()
    for _, t in rows[3:]:
        data = np.frombuffer(t.encode(), np.uint8)
        x, c = masked_lm.tokens(data, np.array([0, len(data)]), number)
        seen.add(tuple(x.tolist()))
        word = t.split()[2].encode()
        assert c[0] == 4 + len(word) and (x[-1 - len(word) : -1] - masked_lm.BYTES).tolist() == list(word)
    assert len(seen) == 3
    got = {r.doc_id: r.log_likelihood for r in masked_lm.pseudo_likelihood(df, one_in=1).collect()}
    assert len({got[10], got[11], got[12]}) == 3
    # the difference is that of the counted spellings
    pairs, before = Counter(), Counter()
    for _, t in rows:
        for w in t.split():
            data = np.frombuffer(w.encode(), np.uint8)
            if masked_lm.tokens(data, np.array([0, len(data)]), number)[0][0] == masked_lm.MARK:
                for a, b in zip([256, *w.encode()], [*w.encode(), 256]):
                    pairs[a, b] += 1
                    before[a] += 1

    def spelled(w):
        return sum(math.log(pairs[a, b] / before[a]) for a, b in zip([256, *w], [*w, 256]))

    assert math.isclose(got[10] - got[12], spelled(b"banana") - spelled(b"xq#7"), abs_tol=1e-4)


def test_registered_masked_query_trains_on_every_document(spark, tmp_path):
    """Before, seven of eight documents never trained the network of the registered query, and null ids none."""
    from weft.llm import queries

    rows = [(k, f"alpha beta w{k} gamma") for k in range(12)] + [(None, "alpha beta gamma delta")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    trained = []
    whole = masked_lm.train

    def watched(shards, *args, **kwargs):
        trained.extend(n for r in shards.where("shard >= 0").collect() for n in np.frombuffer(r.lengths, "<i4"))
        return whole(shards, *args, **kwargs)

    masked_lm.train = watched
    try:
        got = queries.queries()["op6_masked_pseudo_likelihood"](spark, str(tmp_path)).collect()
    finally:
        masked_lm.train = whole
    assert len(got) == len(rows) and trained == [4] * 13


def sellers(p, t):
    """Least edits that turn p into some part of t."""
    last = [0] * (len(t) + 1)
    for i in range(len(p)):
        row = [i + 1]
        for j in range(len(t)):
            row.append(min(last[j] + (p[i] != t[j]), last[j + 1] + 1, row[j] + 1))
        last = row
    return min(last)


def test_windows_at_every_start_are_verified():
    """Excerpts that begin between multiples of 20, with and without edits: before, most were called clean."""
    rng = np.random.default_rng(6)
    item = bytes(rng.integers(97, 123, 130).tolist())
    index = Index([(1, item)], 80, 6)

    def found(t):
        return [e for _, _, e in index.search(np.frombuffer(t, np.uint8), np.array([0, len(t)]))]

    for s in range(51):
        noise = [bytes(rng.integers(48, 58, 60).tolist()) for _ in range(2)]
        assert found(noise[0] + item[s : s + 80] + noise[1]) == [0]
    hits = 0
    for k in range(40):
        x = list(item[(s := int(rng.integers(0, 51))) : s + 80])
        for p in rng.integers(0, 80, rng.integers(3, 9)).tolist():
            x[p] = [[], [48], [x[p], 49]][int(rng.integers(0, 3))] if isinstance(x[p], int) else x[p]
        part = bytes(b for v in x for b in (v if isinstance(v, list) else [v]))
        t = part if k % 4 == 0 else b"5" * 30 + part + b"7" * 30
        want = min(sellers(item[a : a + 80], t) for a in range(max(0, s - 8), min(51, s + 9)))
        assert found(t) == ([want] if want <= 6 else [])
        hits += want <= 6
    assert 5 < hits < 40


def test_long_and_short_benchmarks_give_the_same_rows(spark, monkeypatch):
    """Null and repeated ids with a benchmark in parts: before, rows of one id became one and judged each other."""
    rng = np.random.default_rng(7)
    words = ["".join(map(chr, rng.integers(97, 123, 7))) for _ in range(400)]
    lists = [(k, " ".join(words[k * 20 : k * 20 + 20])) for k in range(12)] + [(3, " ".join(words[300:320])), (None, " ".join(words[330:350]))]
    items = spark.createDataFrame(lists, "item_id long, text string")
    clean = " ".join(words[380:])
    rows = [(None, clean), (None, lists[2][1]), (None, None), (None, lists[2][1]), (5, clean), (5, clean + lists[1][1] + lists[7][1]), (5, None), (6, lists[12][1]), (7, ""), (7, lists[0][1].upper())]
    docs = spark.createDataFrame([(i, t, k) for k, (i, t) in enumerate(rows)], "doc_id long, text string, digest int")

    def both():
        judged = sorted(map(str, contaminated(docs, items).collect()))
        return judged, sorted(map(str, clean_documents(docs, items).collect()))

    short = both()
    monkeypatch.setattr(decontaminate, "INDEX_BYTES", 15000)
    assert short == both() and len(short[0]) == len(rows) and len(short[1]) == 5


def test_trees_follow_the_depth(spark):
    """Recall of a pair whose nodes all branch, simulated, with the trees of each depth: before, 10 trees at any depth."""
    from weft.llm import path_join

    rng = np.random.default_rng(8)
    for branchings in (1, 3, 7):
        trees = path_join.trees_for(branchings)
        alive = (rng.random((4000, trees)) < 0.85).astype(int)
        for _ in range(branchings):
            children = alive + rng.binomial(alive, path_join.SECOND / 1000)
            alive = rng.binomial(children, 0.85)
        one = (alive == 0).mean()
        assert one**trees < 2 * path_join.MISSED and one**10 > path_join.MISSED or branchings == 1
    assert path_join.trees_for(7) > 10 >= path_join.trees_for(0)


def test_every_pair_of_branching_nodes_is_linked(spark):
    """Pair recall at the default number of trees and depth, with small leaves: clouds round a middle whose members are often
    unlike each other, and texts that share a line only."""
    from weft.llm.path_join import near_duplicate_classes
    from test_operators import classes

    rng = np.random.default_rng(9)
    line = "this very line stands in all of these texts "
    rows = []
    for middle in range(3):
        base = [f"m{middle}w{k}" for k in range(110)]
        for _ in range(170):
            t = list(base)
            for p in rng.integers(0, 110, rng.integers(0, 6)):
                t[p] = f"x{rng.integers(0, 10**6)}"
            rows.append((len(rows), " ".join(t)))
    for _ in range(200):
        rows.append((len(rows), line + " ".join(f"y{rng.integers(0, 10**6)}" for _ in range(30))))
    sets, want = classes(rows)
    for leaf in (32, 64):
        got = {r.doc_id: r.component_id for r in near_duplicate_classes(spark.createDataFrame(rows, "doc_id long, text string"), leaf=leaf).collect()}
        assert got == want
    assert 20 < len(set(want.values())) < len(rows) - 60


def test_periodic_and_long_texts_end_soon():
    """A megabyte of one pattern against items of the same pattern, and of one that is always just beyond the budget."""
    import time

    unit = b"abcdefghijklm "
    index = Index([(1, unit * 15), (2, b"the needle that lies in a very long text and is a copy of a test item, word by word")], 80, 6)

    def found(t):
        return index.search(np.frombuffer(t, np.uint8), np.array([0, len(t)]))

    begin = time.perf_counter()
    assert found(unit * 75000) == [(0, 0, 0)]
    near = b"".join(b"abcdefghijkl" + bytes([48 + k % 10]) + b" " for k in range(75000))  # 5 or 6 edits in 80 bytes
    got = found(near)
    assert got and got[0][:2] == (0, 0) and got[0][2] == min(sellers((unit * 15)[a : a + 80], near[:400]) for a in range(14))
    far = b"".join(b"abcdefghij" + bytes([48 + k % 10, 48 + k % 7]) + b"m " for k in range(75000))  # more than the budget everywhere
    assert found(far) == []
    assert time.perf_counter() - begin < 30
    # the needle anywhere in a long text, at the border of two pieces, too
    rng = np.random.default_rng(3)
    noise = bytes(rng.integers(97, 123, 100_000).tolist())
    for at in (0, decontaminate.PIECE - 40, decontaminate.PIECE + 3, 2 * decontaminate.PIECE - 79, 99_990):
        t = noise[:at] + index.items[1][1][:40] + b"#" + index.items[1][1][40:] + noise[at:]
        assert (0, 1) in {x[:2] for x in found(t)} and min(e for _, n, e in found(t) if n == 1) <= 1


def test_shards_are_leaves_of_a_median_tree(spark):
    """Every inner node of the tree, rebuilt from the shards: split along its widest dimension, at a weighted median."""
    import xxhash

    from weft.llm.kd_shards import kd_shards

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    shard = {r.doc_id: r.shard for r in kd_shards(docs, leaves=8, tolerance=1 / 64).collect()}

    def code(x):
        return -1.0 if x is None else float(((xxhash.xxh64(x.encode(), seed=42).intdigest() + 2**63) % 2**64 - 2**63) % (1 << 20))

    rows = []
    for r in docs.collect():
        size = len((r.text or "").encode()) + 1
        rows.append((shard[r.doc_id], size, np.array([math.log2(size), float(r.n_chars if r.n_chars is not None else -1), float(r.doc_id), code(r.source), code(r.lang)])))
    every = np.stack([x for _, _, x in rows])
    spread = np.ptp(every, axis=0)
    leaf = sum(w for _, w, _ in rows) / 8
    heaviest = max(w for _, w, _ in rows)
    for level in range(3):
        for node in range(1 << level):
            own = [(s >> (2 - level) & 1, w, x) for s, w, x in rows if s >> (3 - level) == node]
            at = np.stack([x for _, _, x in own])
            share = np.where(spread > 0, np.ptp(at, axis=0) / np.where(spread > 0, spread, 1), 0)
            widest = int(share.argmax())
            low, high = ([(w, x[widest]) for side, w, x in own if side == s] for s in (0, 1))
            # values in the finest bins of the dimension may be parted by the texts' hashes
            step = np.ptp(at[:, widest]) / 2**20
            assert max(v for _, v in low) <= min(v for _, v in high) + step
            assert abs(sum(w for w, _ in low) - sum(w for w, _ in high)) <= 2 * (leaf / 64 + heaviest)


def test_sketch_likeness_against_whole_sets(spark):
    """Likeness of edited and next texts, from the definition on whole sets of shingles; every shingle has one hash."""
    from test_operators import shingle_set

    from weft.llm.common import shingles, words
    from weft.llm.scaled_sketch import edited_likeness

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("doc_id < 400 or n_chars > 8000")
    rows = sorted(((r.doc_id, r.text) for r in docs.collect()), reverse=True)
    got = {r.doc_id: r for r in edited_likeness(docs).collect()}
    off, seen = [], 0
    for k, (i, a) in enumerate(rows):
        b, n = rows[(k + 1) % len(rows)][1], len(a)
        x, y, z = shingle_set(a), shingle_set(a[: n - n // 3] + b[: n // 3]), shingle_set(b)
        data = np.frombuffer(a.encode(), np.uint8)
        h, counts, _, _ = words(data, np.array([0, len(data)]))
        assert len(np.unique(shingles(h, counts)[0])) == len(x)
        for said, other in ((got[i].near_edited, y), (got[i].near_next, z)):
            if min(len(x), len(other)) > 800:
                off.append(said - len(x & other) / min(len(x), len(other)))
                seen += 1
    assert seen > 20 and max(map(abs, off)) < 0.2 and abs(np.mean(off)) < 0.03


def test_texts_that_share_alignments_are_judged_as_if_alone(monkeypatch):
    """An edited copy in many texts, one of which holds an exact copy too: before, alignments that the exact copy made needless
    for its own text were left out for the others, which then had edits that nothing had computed."""
    monkeypatch.setattr(decontaminate, "ALIGNED", 8)
    rng = np.random.default_rng(8)
    item = bytes(rng.integers(97, 123, 200, np.uint8))
    index = Index([(1, item)], 80, 6)
    edited = bytearray(item)
    for k in [*range(10, 110, 22), 150, 190]:  # fewest in one window only
        edited[k] = 48
    tails = [bytes(rng.integers(97, 123, 60, np.uint8)) for _ in range(150)]
    texts = [bytes(edited) + bytes(200) + (item if k % 50 == 0 else b"") + tail for k, tail in enumerate(tails)]
    data, offs = np.frombuffer(b"".join(texts), np.uint8), np.cumsum([0, *map(len, texts)])
    alone = [(k, n, e) for k, t in enumerate(texts) for _, n, e in index.search(np.frombuffer(t, np.uint8), np.array([0, len(t)]))]
    assert len(alone) == len(texts) and {e for k, _, e in alone if k % 50} == {min(sellers(item[a : a + 80], texts[1]) for a in range(121))}
    assert index.search(data, offs) == alone


def test_idle_workers_give_memory_back(monkeypatch):
    """A mapper gives back what it has freed when it ends, not only when the worker's next task begins."""
    from weft.llm import bwt_dedup, common

    calls = []
    monkeypatch.setattr(common, "trim", lambda: calls.append("trim"))
    for run in (bwt_dedup._scan(50, 4, 1 / 128), bwt_dedup._answer(2), bwt_dedup._contexts(50, 4), bwt_dedup._resolve(50, 2, 1 << 14), bwt_dedup._cut(False, 50)):
        calls.clear()
        assert list(run(iter(()))) == [] and calls == ["trim", "trim"]


def test_sets_are_moved_as_packed_texts(spark, monkeypatch):
    """The join's stored tables are small beside the texts: before, each set was moved as hashes of eight bytes a word, and
    coordinates were kept twice. A row that repeats an id with another text does not stand for that id's set."""
    from weft.llm import path_join

    rng, rows = np.random.default_rng(8), []
    for k in range(0, 300, 2):
        t = [f"w{x}" for x in rng.integers(0, 900, 1500)]
        rows += [(k, " ".join(t)), (k + 1, " ".join([*t[:-1], "other"]))]
    rows += [(0, "another text under the first id"), rows[0]]
    written = {}

    def stored(df, name, where, store=path_join.stored):
        out = store(df, name, where)
        files = spark._jvm.org.apache.hadoop.fs.Path(f"{where}/{name}")
        written[name] = files.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(files).getLength()
        return out

    monkeypatch.setattr(path_join, "stored", stored)
    got = path_join.near_duplicate_classes(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert len(got) == len(rows) and all(r.component_id == r.doc_id - r.doc_id % 2 for r in got)
    assert sum(written.values()) < 0.8 * sum(len(t) for _, t in rows)


def test_ids_that_no_pair_has_are_not_shuffled(spark):
    from weft.llm.path_join import _likely

    ids = spark.range(20_000)
    texts, wanted = ids.selectExpr("id least", "cast(id as string) text"), ids.where("id % 10 = 0").selectExpr("id least")
    got = {r.least for r in _likely(texts, wanted).collect()}
    assert got >= set(range(0, 20_000, 10)) and len(got) < 6_000
    assert _likely(texts, wanted.limit(0)).count() == 0


def shuffled(spark):
    """Bytes written to shuffle files so far."""
    jvm = spark._jvm
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark._sc._gateway.new_array(jvm.double, 0), jvm.java.util.ArrayList())
    return sum(stages.apply(k).shuffleWriteBytes() for k in range(stages.size()))


def test_nodes_move_low_bytes(spark):
    """Texts that share a line, so that nodes branch: before, each set brought 512 bytes of coordinates to each of its nodes, and
    all sets brought them to each level that branches."""
    from weft.llm.path_join import near_duplicate_classes
    from test_operators import classes

    rng, line = np.random.default_rng(10), "this very line stands in all of these texts "
    rows = [(k, line + " ".join(f"y{rng.integers(0, 10**6)}" for _ in range(12))) for k in range(900)]
    rows += [(900 + k, rows[k][1] + " more") for k in range(60)]
    before = shuffled(spark)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")  # else what is shuffled depends on which side ends first
    try:
        got = near_duplicate_classes(spark.createDataFrame(rows, "doc_id long, text string"), leaf=128, depth=3).collect()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert {r.doc_id: r.component_id for r in got} == classes(rows)[1]
    assert 0 < shuffled(spark) - before < 7000 * len(rows)


def test_equal_low_bytes_hide_no_link():
    """Two linked sets whose coordinates of the first tree have equal low bytes only are not taken as that tree's pair."""
    import pyarrow as pa

    from weft.llm import path_join
    from weft.llm.common import strings

    base = " ".join(f"w{k}" for k in range(60))
    texts = [base, *(f"{base} {k}" for k in range(3000))]
    sets, sizes = path_join._sets(*strings(pa.array(texts)))
    parts = path_join._sketches(sets, sizes)
    first, low = parts[:, 0].astype(np.int64), parts.astype(np.uint8)
    assert (path_join._sketches(sets, sizes, 3) == parts[:, :3]).all()
    least = {int(v): k for k, v in enumerate(first)}
    pairs = [(j, k) for j in least.values() for k in least.values() if j < k and (first[j] - first[k]) % 256 == 0]
    assert pairs
    for j, k in (pairs[0], (1, 2)):
        rows = {"node": [7, 7], "tree": [1, 1], "rid": [b"a", b"b"], "label": [b"a", b"b"], "n": sizes[[j, k]], "low": [low[j].tobytes(), low[k].tobytes()]}
        rows |= {"mask": [3, 3], "packed": [path_join._packed(texts[j].encode()), path_join._packed(texts[k].encode())]}
        found = [x for b in path_join._exact(0.68)(iter([pa.RecordBatch.from_pydict(rows)])) for x in b.to_pylist()]
        assert found == ([{"u": b"a", "v": b"b"}] if first[j] != first[k] else [])
