import pytest

from oracle import connect, same
from termgrain import registry

#: One or two of each family; the driver compares all of them.
CHOSEN = "q_tokens q_maximal_runs q_nesting q_termhood q_part_termhood q_order_bitext q_truth q_retok_balanced q_align_probs q_sweep_abc q_conversion_origin q_bleu q_lexical_em_1 q_lm_logp q_join_asof q_rollup q_win_session q_tumbling q_cosine_topk q_page_text q_prose_sweep q_prose_precision q_third_case q_conversion_pairs q_association q_extract_exact q_harmonize_source q_join_bloom q_udtf_parts".split()


@pytest.fixture(scope="module")
def con(sf):
    return connect(sf)


@pytest.mark.parametrize("name", CHOSEN)
def test_equals_sql(spark, con, sf, name):
    same(spark, con, registry.QUERIES[name], registry.ORACLES[name], sf)


def test_every_oracle_has_a_query():
    assert set(registry.ORACLES) <= set(registry.QUERIES)


def test_entry_imports_without_llm(monkeypatch):
    import builtins
    import importlib
    import sys

    real = builtins.__import__

    def gone(name, *a, **k):
        if name == "corpus_pipeline" or name.startswith("termgrain.llm"):
            raise ImportError(name)
        return real(name, *a, **k)

    monkeypatch.setattr(builtins, "__import__", gone)
    sys.modules.pop("__spark_entry__", None)
    entry = importlib.import_module("__spark_entry__")
    assert "q_termhood" in entry.queries() and not any(k.startswith("op") for k in entry.queries())
    sys.modules.pop("__spark_entry__", None)


def test_conversion_yields_pairs(spark, sf):
    assert registry.QUERIES["q_conversion_pairs"](spark, sf).count() > 0
    assert registry.QUERIES["q_added_by_c"](spark, sf).agg({"n": "max"}).first()[0] > 0


@pytest.mark.parametrize("name", ["q_sampled_precision", "q_recall"])
def test_judged_pairs_are_those_of_the_prose_corpus(spark, con, sf, name):
    same(spark, con, registry.QUERIES[name], registry.ORACLES[name], sf)


@pytest.mark.parametrize("name", ["q_charmap", "q_tagmap"])
def test_maps_are_applied_to_a_given_table(spark, con, sf, name):
    same(spark, con, registry.QUERIES[name], registry.ORACLES[name], sf)
    got = registry.QUERIES[name](spark, sf)
    assert any(f.endswith("documents.parquet") for f in got.inputFiles())
    assert sum(r["n"] for r in got.collect()) > 0


def test_context_words_without_exchanged_sentences(spark, con, sf):
    same(spark, con, registry.QUERIES["q_context_rank"], registry.ORACLES["q_context_rank"], sf)
    plan = registry.QUERIES["q_context_rank"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "Generate" not in plan  # neighbours were exploded and joined for every window


def test_plan_has_draws_of_every_size(spark, con, sf):
    same(spark, con, registry.QUERIES["q_draw_plan"], registry.ORACLES["q_draw_plan"], sf)
    assert "range(1, 1000 + 1)" not in registry.ORACLES["q_draw_plan"]
    assert registry.QUERIES["q_draw_plan"](spark, sf).agg({"size": "max"}).first()[0] > 1000
