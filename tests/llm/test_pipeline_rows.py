"""The whole pipeline against a plain one, on rows with nulls, repeated ids and equal texts, and on empty tables."""

import hashlib
from collections import Counter, defaultdict

import numpy as np
import pandas as pd
import xxhash
from test_operators import posterior_by_hand, shingle_set

from weft.llm.bayes_quality import evidence, train
from weft.llm.common import table
from weft.llm.decontaminate import normal

SF = "/root/testdata/sf0.001"
ITEM = "the quick heron measured nine brass kettles beside a frozen canal before the judge"


def least_edits(p, t):
    """Least edits that turn p into some part of t."""
    t = np.frombuffer(t, np.uint8)
    last = np.zeros(len(t) + 1, int)
    j = np.arange(len(t) + 1)
    for i, c in enumerate(p):
        row = np.concatenate([[i + 1], np.minimum(last[:-1] + (t != c), last[1:] + 1)])
        last = np.minimum.accumulate(row - j) + j
    return last.min()


def number(row):
    if row["doc_id"] is not None:
        return row["doc_id"]
    h = xxhash.xxh64((row["text"] or "").encode(), seed=42).intdigest() if row["text"] is not None else 42
    return (1 << 62) + h % (1 << 61)


def order(row):
    t = row["text"]
    return (number(row), hashlib.md5(("n" if t is None else f"v{len(t)}:{t}").encode()).hexdigest(), row["lang"] or "", row["source"] or "", row["n_chars"])


def plain_pipeline(spark, where, rows, items):
    model = train(table(spark, where, "documents"), table(spark, where, "labels"))
    frame = spark.createDataFrame([(k, r["text"], r["source"], r["lang"]) for k, r in enumerate(rows)], "doc_id long, text string, source string, lang string")
    told = {r.doc_id: (r.doc_id, r.host, r.path, r.evidence, r.p) for r in evidence(frame, model).collect()}
    judged = posterior_by_hand([told[k] for k in range(len(rows))])
    rows = [r for k, r in enumerate(rows) if judged[k][2] >= 0.5]
    yield rows
    # near duplicates
    sets = [shingle_set(r["text"]) for r in rows]
    up = list(range(len(rows)))

    def root(v):
        while up[v] != v:
            v = up[v]
        return v

    holders = defaultdict(list)
    for k, s in enumerate(sets):
        common = Counter(j for x in s for j in holders[x])
        for x in s:
            holders[x].append(k)
        for j, c in common.items():
            if 100 * c >= 85 * (len(s) + len(sets[j]) - c):
                up[max(root(k), root(j))] = min(root(k), root(j))
    best = {}
    for k, r in enumerate(rows):
        if sets[k] and (root(k) not in best or order(r) < order(rows[best[root(k)]])):
            best[root(k)] = k
    rows = [r for k, r in enumerate(rows) if not sets[k] or best[root(k)] == k]
    yield rows
    # repeated passages
    texts, first = [(number(r), (r["text"] or "").encode()) for r in rows], {}
    for i, b in texts:
        for k in range(len(b) - 49):
            first[b[k : k + 50]] = min(first.get(b[k : k + 50], i), i)
    out = []
    for r, (i, b) in zip(rows, texts):
        gone = bytearray(len(b))
        for k in range(len(b) - 49):
            if first[b[k : k + 50]] < i:
                gone[k : k + 50] = b"\1" * 50
        left, at = [], 0
        for c in b.decode():
            n = len(c.encode())
            left += [] if all(gone[at : at + n]) else [c]
            at += n
        left = "".join(left)
        if not any(gone) or left.strip(" "):
            out.append(r | {"text": r["text"] if r["text"] is None else left, "n_chars": None if r["text"] is None else len(left)})
    rows = out
    yield rows
    # passages of the benchmark
    rows = [r for r in rows if all(least_edits(normal(x)[:80], normal(r["text"])) > 6 for x in items)]
    yield rows


def test_pipeline_on_hostile_rows(spark, tmp_path):
    import corpus_pipeline
    from weft import _tokenizer_assets
    from tokenizers import Tokenizer

    docs = pd.read_parquet(f"{SF}/documents.parquet")
    base = docs.to_dict("records")
    labels = pd.read_parquet(f"{SF}/labels.parquet")
    good = set(labels[labels.quality == 1].doc_id)
    fine = [r for r in base if r["doc_id"] in good and len(r["text"]) > 800]
    a, b, c, d, e = fine[:5]

    def near(t, k):
        w = t.split(" ")
        w[k] = "changed"
        return " ".join(w)

    extra = [
        a | {"doc_id": None}, a | {"doc_id": None}, a, a, a | {"source": None, "lang": None},  # equal texts, rows, ids
        b | {"text": near(b["text"], 3)}, b | {"doc_id": None, "text": near(b["text"], 90)},  # an id with two near texts
        c | {"doc_id": b["doc_id"]}, d | {"doc_id": a["doc_id"], "text": d["text"] + " " + e["text"]},  # an id with other texts
        c | {"doc_id": 10**6, "text": "é€ " + c["text"][100:500] + " ü" + d["text"][200:600] + "日本"},
        e | {"doc_id": 10**6 + 1, "text": e["text"] + " " + ITEM.upper()}, e | {"doc_id": None, "text": d["text"][::2] + " " + ITEM.replace("brass", "bras")},
        d | {"doc_id": 10**6 + 2, "text": None}, d | {"doc_id": None, "text": ""}, d | {"doc_id": 10**6 + 3, "text": " \n"}, e | {"doc_id": 5 * 10**6, "text": " ".join(f"w{k * 7919 % 10007}" for k in range(3000))},
        # texts only of rows without an id
        *[e | {"doc_id": None, "text": near(" ".join(reversed(e["text"].split(" "))), k)} for k in (4, 4, 9)],
    ]
    rows = [{k: r[k] for k in corpus_pipeline.COLUMNS} for r in base + extra]
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    where = str(tmp_path)
    spark.createDataFrame([tuple(r.values()) for r in rows], schema).repartition(3).write.parquet(f"{where}/documents.parquet")
    spark.read.parquet(f"{SF}/labels.parquet").write.parquet(f"{where}/labels.parquet")
    items = [ITEM]
    spark.createDataFrame([(1, ITEM), (1, ITEM)], "item_id long, text string").write.parquet(f"{where}/benchmark.parquet")
    kept, stages = table(spark, where, "documents"), corpus_pipeline.STAGES
    sizes = []
    for (name, stage), want in zip(stages[:-1], plain_pipeline(spark, where, rows, items)):
        kept = stage(spark, kept, where).cache()
        got = Counter(tuple(r) for r in kept.collect())
        assert got == Counter(tuple(r[k] for k in corpus_pipeline.COLUMNS) for r in want), name
        sizes.append(len(want))
    assert len(rows) > sizes[0] > sizes[1] >= sizes[2] > sizes[3] > 50
    tool = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    ids = Counter((r["doc_id"], len(tool.encode(r["text"] or "", add_special_tokens=False).ids) + 1) for r in want)
    pieces = corpus_pipeline.run(spark, where).collect()
    assert Counter((p.doc_id, p.doc_tokens) for p in pieces if p.start == 0) == ids
    assert sum(p.length for p in pieces) == sum(n * k for (_, n), k in ids.items())


def test_pipeline_on_empty_tables(spark, tmp_path):
    import corpus_pipeline

    for name in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"{SF}/{name}.parquet").where("false").write.parquet(f"{tmp_path}/{name}.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
