"""The pipeline stage by stage, each against plain Python on its own input."""

import collections

import corpus_pipeline as cp
from strandex.llm import decontam
from strandex.llm.common import settle
from tests.llm.test_operators import _components, _sets


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    stages = dict(cp.STAGES)
    rows = lambda df: {r.doc_id: r for r in df.collect()}

    first = settle(stages["quality_classifier"](spark, docs, sf), "t")
    labels = {r.doc_id: (r.quality, r.toxic) for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    kept = rows(first)
    good = [d for d, m in labels.items() if m == (1, 0)]
    assert sum(d in kept for d in good) >= 0.95 * len(good)

    second = settle(stages["near_dedup"](spark, first, sf), "t")
    ids = sorted(kept)
    group = _components(_sets([kept[d].text for d in ids], 5))
    assert sorted(rows(second)) == [ids[i] for i, g in enumerate(group) if g == i]

    third = settle(stages["decontamination"](spark, second, sf), "t")
    items = [decontam.letters(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    clean = {d for d, r in rows(second).items() if not any(x in decontam.letters(r.text) for x in items)}
    assert set(rows(third)) == clean

    fourth = settle(stages["pii"](spark, third, sf), "t")
    assert set(rows(fourth)) == clean and not [r for r in rows(fourth).values() if "@" in r.text and ".com" in r.text]
    assert all(df.columns == columns for df in (first, second, third, fourth))

    last = stages["mixing"](spark, fourth, sf).collect()
    words = collections.Counter()
    for r in last:
        assert 1 <= r.copies <= 3
        words[r.source] += r.copies * len((r.text or "").split())
    total = sum(len((r.text or "").split()) for r in rows(fourth).values())
    assert abs(sum(words.values()) - total) < 0.1 * total


def test_run_is_the_chain(spark, sf):
    out = cp.run(spark, sf)
    assert out.count() > 50 and set(out.columns) > {"doc_id", "text", "copies"}


def _tables(spark, tmp_path, documents, labels, benchmark):
    spark.createDataFrame(documents, "doc_id long, text string, lang string, source string, n_chars long, copies int, unit string, key double, _unit string, _ratio string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame(benchmark, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    return str(tmp_path)


def test_odd_documents(spark, tmp_path):
    """Nulls in any column, blank and long texts, repeated rows and ids, and columns whose names the stages use."""
    plain = [f"plain words number {i} stand here with others {i * 7} and more of them {i % 5}" for i in range(40)]
    texts = [None, "", " \n", "a", "word " * 20_000, "x" * 100_000, "é \U0001f600", *plain, *plain[:3], "mail me: anna@example.com now"]
    documents = [(None if i % 11 == 3 else i % 45, t, None if i % 4 == 0 else "en", None if i % 5 == 0 else f"s{i % 3}", None, 7, "u", 1.5, "v", "w") for i, t in enumerate(texts)]
    sf = _tables(spark, tmp_path, documents, [(1, 1, 0), (None, 1, None), (9, None, None), (9, 0, 1)], [(1, "x" * 300), (None, None), (2, "")])
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for name, stage in cp.STAGES[:-1]:
        docs = settle(stage(spark, docs, sf), name)
        assert docs.columns == spark.read.parquet(f"{sf}/documents.parquet").columns
    assert not docs.filter("text LIKE 'xxxx%'").count() and not docs.filter("text LIKE '%@example%'").count()
    out = cp.run(spark, sf)
    rows = out.collect()
    assert rows and all(1 <= r.copies <= 3 for r in rows)
    assert any(r.doc_id is None for r in rows) and any(r.source is None for r in rows)


def test_empty_documents(spark, tmp_path):
    sf = _tables(spark, tmp_path, [], [], [])
    assert cp.run(spark, sf).count() == 0
