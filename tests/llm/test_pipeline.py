"""The pipeline: stages in order, each on all its predecessor kept, against the operators one by one."""

import re

import corpus_pipeline
from edgetile.llm import importance, jaccard, lines, packing, pii

from test_operators import EXTRA, awkward, docs, labels, prose


def test_stages(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_dedup", "pii", "packing"]
    got = sorted(map(tuple, corpus_pipeline.run(spark, sf).collect()))
    a = importance.resample(d, spark.read.parquet(f"{sf}/labels.parquet"), full_rows=True)
    assert a.columns == d.columns
    b = lines.dedup(a, drop_emptied=True)
    c = jaccard.dedup(b)
    e = pii.redact(c)
    assert e.columns == d.columns
    texts = {r.doc_id: r.text for r in e.collect()}
    rows = sorted(map(tuple, packing.best_fit(e).collect()))
    assert got == rows
    words = {}
    for r in rows:
        words[r[0]] = words.get(r[0], 0) + r[3]
    assert words == {i: len(t.split()) for i, t in texts.items() if t.split()}
    assert not any(re.search(r"[\w.]+@[\w.]+\.com", t) for t in texts.values())
    assert not any(pii._luhn(n) for t in texts.values() for n in re.findall(r"(?<![\w.])\d{13,19}(?![\w.])", t))


def test_registered():
    import __spark_entry__ as entry

    q = entry.queries()
    assert "pipeline" in q and all(any(k.startswith(f"op{n}_") for k in q) for n in range(1, 11))


def stages(spark, docs, folder):
    """Rows of each stage, every one on what its predecessor wrote."""
    out = []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, folder).write.parquet(f"{folder}/{k}")
        docs = spark.read.parquet(f"{folder}/{k}")
        out.append(docs)
    return out


def test_awkward_tables(spark, tmp_path):
    """Nulls in any column, empty, blank and long texts, repeated rows, ties and columns with clashing names, through all stages."""
    d = awkward(spark)
    lab = labels(spark, [(1, 1, 0), (5, 1, 0), (7, 0, 0), (None, 1, 0), (6, None, None), (1, 1, 0)])
    d.write.parquet(f"{tmp_path}/documents.parquet")
    lab.write.parquet(f"{tmp_path}/labels.parquet")
    a, b, c, e, packed = stages(spark, d, str(tmp_path))
    assert a.columns == b.columns == c.columns == e.columns == d.columns
    assert all(r[x] == 7 for t in (a, b, c, e) for r in t.collect() for x in EXTRA)
    kept = {r.doc_id for r in a.collect()}
    assert 7 not in kept and {1, 3, 4, 5, None} <= kept  # the bad one goes; textless rows compete with weight 0, and doc 2 has unlucky noise
    assert c.where("doc_id = 1").count() == 1  # repeated rows are one group
    assert {r.doc_id for r in packed.collect()} <= {1, None, 5, 6}
    got = sorted(map(repr, corpus_pipeline.run(spark, str(tmp_path)).collect()))
    assert got == sorted(map(repr, packed.collect()))


def test_empty_tables(spark, tmp_path):
    d = awkward(spark).limit(0)
    for name, table in (("documents", d), ("labels", labels(spark, []))):
        table.write.parquet(f"{tmp_path}/{name}.parquet")
    found = stages(spark, d, str(tmp_path))
    assert all(t.count() == 0 for t in found) and all(t.columns == d.columns for t in found[:-1])
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0


def test_decisions_take_effect(spark, tmp_path):
    """A small corpus with one case for each stage."""
    good = [" ".join(f"word{(7 * i + 3 * k) % 211}" for k in range(60)) for i in range(12)]
    bad = ["$$$ ### !!! " * 30 for _ in range(4)]
    shared = "\n".join(f"a line that many documents share, number {k}, of some length" for k in range(4))
    texts = good + bad + [f"start here\n{shared}\nfirst {prose(1, 80)}", f"begin there\n{shared}\nsecond {prose(2, 80)}"]
    near = prose(5, 90).split()
    texts += [" ".join(near), " ".join(near[:-1]), "write to bob.99@mail3.example.com " + prose(7, 50)]
    d = docs(spark, texts)
    d.write.parquet(f"{tmp_path}/documents.parquet")
    labels(spark, [(i, int(i < 12), 0) for i in range(16)] + [(i, 1, 0) for i in range(16, len(texts))]).write.parquet(f"{tmp_path}/labels.parquet")
    a, b, c, e, packed = (t.collect() for t in stages(spark, d, str(tmp_path)))
    kept = {r.doc_id for r in a}
    assert not kept & set(range(12, 16)) and kept >= {*range(12), *range(16, len(texts))}
    line = {r.doc_id: r.text for r in b}
    assert shared in line[16] and shared not in line[17] and "second" in line[17]
    assert sum(r.doc_id in (18, 19) for r in c) == 1
    private = next(r for r in e if r.doc_id == len(texts) - 1)
    assert "[EMAIL]" in private.text and "bob.99" not in private.text and private.n_chars == len(private.text)
    assert {r.doc_id for r in packed} == {r.doc_id for r in e}
