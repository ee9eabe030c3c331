"""Every registered query of the engine against its SQL on the small tables, and the plans that scale."""

import pytest

from strandex.plans import oracle
from strandex.plans.queries import QUERIES
from strandex.streaming import queries as streams


@pytest.mark.parametrize("name", sorted(oracle.SQL))
def test_against_sql(name, against_sql):
    against_sql(QUERIES[name], oracle.SQL[name])


@pytest.mark.parametrize("name", sorted(streams.SQL))
def test_stream_against_sql(name, against_sql):
    against_sql(streams.QUERIES[name], streams.SQL[name])


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(oracle.SQL)))
def test_others_run(name, spark, sf):
    assert QUERIES[name](spark, sf).count() > 0


def test_orders_are_bijections(spark, sf):
    for name in ("order_intersection_local", "order_intersection_global", "order_intersection_sharded"):
        new = sorted(r.new_id for r in QUERIES[name](spark, sf).collect())
        assert new == list(range(1, len(new) + 1))


def test_global_equals_local(spark, sf):
    a, b = ({r.old_id: r.new_id for r in QUERIES[f"order_intersection_{s}"](spark, sf).collect()} for s in ("local", "global"))
    assert a == b


def test_plans(spark, sf):
    from strandex.plans import collections as c

    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    tokens = plan(QUERIES["tokenize_counts"](spark, sf))
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in tokens and "Python" not in tokens
    assert "Exchange" not in plan(QUERIES["postings_without_shuffle"](spark, sf))
    ranked = plan(c.base_order(spark, sf, "lang_text"))
    assert "SinglePartition" not in ranked and "CartesianProduct" not in ranked


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
    assert set(e.oracle_sql()) <= set(e.queries())


def test_lineitem_space_of_lists_over_shards(against_sql, monkeypatch):
    """Lists count whole, also where they are longer than a shard or a chunk of a block index."""
    from strandex.operators import blocks, gaps

    monkeypatch.setattr(blocks.encode_index, "__defaults__", (blocks.BLOCK, "tokens", True, 1000))
    monkeypatch.setattr(gaps, "CHUNK", 512)
    against_sql(QUERIES["lineitem_space"], oracle.SQL["lineitem_space"])


def test_lookup_carries_values_forward(spark, sf):
    """No frame that reaches to the end of a list: it would be read anew for every number."""
    plan = QUERIES["next_geq_lookup"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Window" in plan and "unboundedfollowing" not in plan


def test_page_shards_grow_with_the_pages(spark, sf, monkeypatch):
    from strandex.plans import queries

    monkeypatch.setattr(queries, "SHARD", 1)
    assert queries.Pages(spark, sf).searched()[0].select("shard").distinct().count() <= 8


def test_sizes_of_many_coders_in_one_pass(spark, sf):
    from strandex.operators import measures
    from strandex.operators.blocks import encode_index
    from strandex.plans.queries import corpus_of

    lists, codecs = corpus_of(spark, sf).lists(), ("vbyte", "word9", "hybrid_vbyte", "hybrid_word")
    many = measures.spaces(lists, codecs, "x", with_headers=True)
    assert sorted(many.collect()) == sorted(r for k in codecs for r in measures.space(encode_index(lists, k, with_tf=False), "x", with_headers=True).collect())
    assert many._jdf.queryExecution().optimizedPlan().toString().count("RepartitionByExpression") == 1
