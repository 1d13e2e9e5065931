"""Worked examples and invariants of the methods."""

import math
import random

import pytest
from pyspark.sql import functions as F

from termgrain.functions import text as T
from termgrain.operators import lexical_em, measures, pairfilter, phrases, retoken, sampling_align, termhood


def types(spark, rows):
    return spark.createDataFrame(rows, "lang string, term_key string, n long, f long")


def test_termhood_by_hand(spark):
    t = types(spark, [("x", "a b", 2, 10), ("x", "a b c", 3, 4), ("x", "d a b", 3, 2), ("x", "p q", 2, 5)])
    got = {r["term_key"]: r["score"] for r in termhood.termhood(t).collect()}
    assert got["a b"] == pytest.approx(10 - (4 + 2) / 2)
    assert got["a b c"] == pytest.approx(math.log2(3) * 4, abs=1e-6)
    assert got["p q"] == pytest.approx(5)


def test_container_holding_a_term_twice_counts_once(spark):
    t = types(spark, [("x", "a b", 2, 9), ("x", "a b a b", 4, 3)])
    got = {r["term_key"]: r["nested_in"] for r in termhood.termhood(t).collect()}
    assert got["a b"] == 1


def test_accepted_containers_only(spark):
    t = types(spark, [("x", "a b", 2, 10), ("x", "a b c", 3, 4)])
    loose = {r["term_key"]: r["score"] for r in termhood.termhood_accepted(t, 100.0).collect()}
    assert loose["a b"] == 10


def corpus(spark):
    return spark.createDataFrame([(1, "a b c d".split()), (2, "x a b".split()), (3, ["z"])], "sent_id long, tokens array<string>")


def test_leftmost_longest_and_score_policy(spark):
    terms = spark.createDataFrame([("a b", 1.0), ("b c d", 9.0), ("a b c", 0.5)], "term_key string, score double")
    longest = {r[0]: r[1] for r in retoken.retokenize(corpus(spark), terms).collect()}
    assert longest == {1: ["a__b__c", "d"], 2: ["x", "a__b"], 3: ["z"]}
    best = {r[0]: r[1] for r in retoken.retokenize(corpus(spark), terms, policy="score").collect()}
    assert best[1] == ["a", "b__c__d"]


def test_strip_restores_and_collisions_add(spark):
    rows = spark.createDataFrame([(["a__b"], ["x"], 2), (["a", "b"], ["x"], 3)], "src_phrase array<string>, tgt_phrase array<string>, c long")
    assert retoken.strip_markers(rows).collect()[0]["c"] == 5
    assert retoken.strip_markers(rows, "max").collect()[0]["c"] == 3


def bitext(spark):
    rows = [(i, ["a", "b"] if i % 2 else ["a", "c"], ["A", "B"] if i % 2 else ["A", "C"]) for i in range(40)]
    return spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>")


def test_sampling_aligner_finds_the_pairs_for_any_partitioning(spark):
    one = sampling_align.align(bitext(spark).repartition(1), 200).collect()
    many = sampling_align.align(bitext(spark).repartition(7), 200).collect()
    assert sorted(map(tuple, one)) == sorted(map(tuple, many))
    assert {("b", "B"), ("c", "C")} <= {(r["src"], r["tgt"]) for r in one}


def test_probabilities_sum_to_one_and_are_one_to_one_above_half(spark):
    p = sampling_align.translation_probs(sampling_align.align(bitext(spark), 300))
    sums = p.groupBy("src").agg(F.sum("p_ts").alias("s")).collect()
    assert all(abs(r["s"] - 1) < 1e-4 for r in sums)
    high = p.where("least(p_ts, p_st) > 0.5").collect()
    assert len({r["src"] for r in high}) == len(high) == len({r["tgt"] for r in high})


def test_draws_follow_the_corpus(spark):
    from termgrain.plans.pipeline import TermPipeline

    n = 20_000
    rows = spark.range(n).select(F.col("id").alias("sent_id"), F.array(F.concat(F.lit("a"), "id"), F.lit("x")).alias("src"), F.array(F.concat(F.lit("b"), "id"), F.lit("y")).alias("tgt"))
    p = TermPipeline().align(rows)
    assert p.where("substr(src, 2) = substr(tgt, 2) and src like 'a%'").count() >= 0.99 * n


def test_systems_at_all_thresholds(spark, sf, monkeypatch):
    from termgrain.plans import mt_queries

    given = []
    p = spark.createDataFrame([("a__b", "x__y", 1, 0.45, 0.65)], "src string, tgt string, c long, p_ts double, p_st double")
    monkeypatch.setattr(mt_queries, "covering_probs", lambda *_: p)
    one = spark.createDataFrame([(1, ["a", "b", "c", "d"], ["a", "b", "c", "d"])], "sent_id long, hyp array<string>, ref array<string>")
    monkeypatch.setattr(mt_queries, "run_system", lambda _, __, pairs: given.append(pairs and pairs.count()) or one)
    got = {r["system"] for r in mt_queries.q_systems(spark, sf).collect()}
    assert got == {"baseline"} | {f"{kind} {k / 10}" for kind in ("a", "a+b+c") for k in range(10)}
    assert given == [None] + [1] * 10 + [0] * 10


def test_dense_ids(spark):
    ids = [r["idx"] for r in sampling_align.dense_ids(bitext(spark)).collect()]
    assert sorted(ids) == list(range(40))


def test_printed_pairs_pass_the_filters_as_counted(spark):
    # 8 pairs with both sides marked pass 0.6, the ratio of 3 and of 2.5 and a native letter fail
    rows = [("a__b", "x__y", 0.7, 0.9), ("a__b__c", "x", 0.9, 0.9), ("a__b", "x__y__z__u__v", 0.8, 0.8), ("a__b", "xø__y", 0.9, 0.9), ("a__b", "x__y", 0.5, 0.9)]
    p = spark.createDataFrame(rows, "src string, tgt string, p_ts double, p_st double")
    a = pairfilter.filter_a(p, 0.6)
    assert a.count() == 3
    assert pairfilter.filter_b(a).count() == 1


def test_script_classes(spark):
    rows = spark.createDataFrame([("電圧",), ("電圧__モード",), ("漢字__の",), ("漢字のモード",), ("abc",)], "tgt string")
    got = [r[0] for r in rows.select(T.script_class(F.col("tgt"))).collect()]
    assert got == ["ideograph", "loan", "ideograph+native", "ideograph+native+loan", "other"]


def test_conversion_ignores_boundaries_and_thresholds(spark):
    align = spark.createDataFrame([("abe__co", "ábéc__o", 0.001), ("ab", "áb", 0.9)], "src string, tgt string, p_ts double")
    assert [r["src"] for r in pairfilter.conversion_pairs(align).collect()] == ["abe__co"]


def test_bleu_identity_and_brevity(spark):
    ref = spark.createDataFrame([(1, "a b c d e".split())], "sent_id long, ref array<string>")
    assert measures.bleu(ref.withColumn("hyp", F.col("ref"))).first()["bleu"] == 1.0
    short = ref.withColumn("hyp", F.slice("ref", 1, 4))
    assert measures.bleu(short).first()["bleu"] == pytest.approx(math.exp(1 - 5 / 4), abs=1e-6)


def test_em_prefers_the_true_word(spark):
    t = {(r["src"], r["tgt"]): r["t"] for r in lexical_em.lexical_em(bitext(spark), 4).collect()}
    assert t["b", "B"] > t["b", "A"] and t["c", "C"] > t["c", "A"]


def test_phrases_and_monotone_decoding(spark):
    b = spark.createDataFrame([(1, ["a", "b"], ["A", "B"])], "sent_id long, src array<string>, tgt array<string>")
    links = spark.createDataFrame([(1, 0, 0), (1, 1, 1)], "sent_id long, i int, j int")
    table = phrases.score_phrases(phrases.extract_phrases(links, b))
    assert {(" ".join(r["src_phrase"]), " ".join(r["tgt_phrase"])) for r in table.collect()} == {("a", "A"), ("b", "B"), ("a b", "A B")}
    out = phrases.decode_monotone(spark.createDataFrame([(5, ["a", "b", "q"])], "sent_id long, src array<string>"), table).first()
    assert out["hyp"] == ["A", "B", "q"]


# Printed pairs, kept or not at 0.6, source, target, both probabilities.
PRINTED_PAIRS = [
    (True, "葡萄糖__浓度", "グルコース__濃度", 0.962121, 0.891228),
    (True, "血糖__正常__水平", "正常__血糖__レベル", 1.0, 1.0),
    (True, "心脏__周期", "心臓__周期", 1.0, 1.0),
    (True, "心收缩__期", "心__収縮__期", 1.0, 0.833333),
    (True, "脂肪__酸酯", "脂肪__酸__エステル", 1.0, 0.983333),
    (True, "糖尿病__小鼠__中肾__小管__上皮__细胞", "上皮__細胞", 1.0, 1.0),
    (True, "上述__液体状", "前記__アルカリ__活性__結合__材", 1.0, 1.0),
    (True, "上述靶__蛋白", "種々の__上記", 1.0, 1.0),
    (False, "糖尿病", "糖尿__病", 1.0, 0.666667),
    (False, "肺癌", "肺__癌", 1.0, 1.0),
    (False, "杀生__物剂", "殺生__物__剤", 0.6, 0.107143),
    (False, "官能__基", "官能__基", 0.25, 0.009231),
    (False, "废__热", "廃__熱", 0.844444, 0.240506),
]
# Printed conversions by origin (0: none needed, 2 and 3), source, target, converted target.
PRINTED_CONVERSIONS = [
    (0, "官能__基", "官能__基", "官能__基"),
    (0, "肺癌", "肺__癌", "肺__癌"),
    (0, "免疫原", "免疫__原", "免疫__原"),
    (2, "脉管", "脈__管", "脉__管"),
    (2, "高温__杀菌", "高温__殺菌", "高温__杀菌"),
    (2, "放射线__源", "放射__線__源", "放射__线__源"),
    (3, "心收缩__期", "心__収縮__期", "心__收缩__期"),
    (3, "废热__回收", "廃__熱__回収", "废__热__回收"),
    (3, "肺气肿", "肺__気腫", "肺__气肿"),
    (3, "添加剂", "添加__剤", "添加__剂"),
    (3, "肝脏__再生__作用", "肝臓__再生__作用", "肝脏__再生__作用"),
]
# The characters those conversions need, by origin.
PRINTED_CHARACTERS = {1: ("", ""), 2: ("脈殺線熱縮腫", "脉杀线热缩肿"), 3: ("収廃気剤臓", "收废气剂脏")}


def test_printed_pairs(spark):
    p = spark.createDataFrame([x[1:] for x in PRINTED_PAIRS], "src string, tgt string, p_ts double, p_st double")
    kept = {(r["src"], r["tgt"]) for r in pairfilter.filter_a(p, 0.6).collect()}
    assert kept == {x[1:3] for x in PRINTED_PAIRS if x[0]}
    further = {(r["src"], r["tgt"]) for r in pairfilter.filter_b(pairfilter.filter_a(p, 0.6), scripts=pairfilter.CJK_SCRIPTS).collect()}
    # the wrong ones go: six words against two, two against five, and a native letter
    assert further == {x[1:3] for x in PRINTED_PAIRS[:5]}


def test_printed_conversions(spark, monkeypatch):
    monkeypatch.setattr(pairfilter, "CHARMAP", PRINTED_CHARACTERS)
    rows = spark.createDataFrame([(x[1], x[2]) for x in PRINTED_CONVERSIONS], "src string, tgt string")
    got = {(r["src"], r["tgt"]): r["converted"] for r in pairfilter.conversion_pairs(rows, scripts=pairfilter.CJK_SCRIPTS).collect()}
    assert got == {(x[1], x[2]): x[3] for x in PRINTED_CONVERSIONS}
    origin = {(r["src"], r["tgt"]): r["origin"] for r in pairfilter.conversion_origin(rows).collect()}
    assert origin == {(x[1], x[2]): x[0] for x in PRINTED_CONVERSIONS}
    lost = spark.createDataFrame([x[1:] for x in PRINTED_PAIRS if not x[0]], "src string, tgt string, p_ts double, p_st double")
    assert pairfilter.conversion_pairs(lost, scripts=pairfilter.CJK_SCRIPTS).count() == lost.count()


def test_printed_script_classes_and_third_case(spark):
    # fixed values: printed samples of the four classes, then of the third case
    rows = spark.createDataFrame([("心__収縮__期",), ("正常__血糖__レベル",), ("ホスト__システム",), ("様々な__分野",), ("好適な__重力__ミキサー",)], "tgt string")
    got = [r[0] for r in rows.select(T.script_class(F.col("tgt"))).collect()]
    assert got == ["ideograph", "loan", "loan", "ideograph+native", "ideograph+native+loan"]
    third = spark.createDataFrame([("控制器", "コント__ローラ"), ("氧化物", "酸化__物"), ("逆变__器", "インバータ"), ("癌细胞", "がん")], "src string, tgt string")
    kinds = {r["src"]: r["kind"] for r in pairfilter.third_case(third, pairfilter.CJK_SCRIPTS).collect()}
    assert kinds == {"控制器": "loan", "氧化物": "unshared", "逆变__器": "loan"}


def test_arrow_engine_equals_the_plan(spark):
    terms = spark.createDataFrame([("a b", 1.0), ("b c d", 9.0), ("a b c", 0.5)], "term_key string, score double")
    rows = corpus(spark)
    plain = lambda df: sorted((r["sent_id"], tuple(r["tokens"])) for r in df.collect())
    assert plain(retoken.retokenize_arrow(rows, terms)) == plain(retoken.retokenize(rows, terms))


def test_source_is_harmonised_to_the_target(spark):
    b = spark.createDataFrame([(1, ["ab", "cd", "x"], ["ábcd", "x"]), (2, ["q"], ["z"])], "sent_id long, src array<string>, tgt array<string>")
    got = {r["sent_id"]: r["src"] for r in retoken.harmonize_source(b, pairfilter.convert).collect()}
    assert got == {1: ["ab__cd", "x"], 2: ["q"]}


def test_groups_of_several_tokens_are_contiguous_and_ordered(spark):
    rows = [(i, ["z", "a", "q"] if i % 2 else ["b", "m", "c"], ["Y", "X"] if i % 2 else ["B", "C"]) for i in range(60)]
    b = spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>")
    got = {(r["src"], r["tgt"]) for r in sampling_align.align(b, 60, max_tokens=3).collect()}
    assert got == {("z a q", "Y X"), ("b m c", "B C")}


def test_groups_tested_in_batches_are_those_of_joins(spark):
    rng = random.Random(4)
    phrases = [["a", "b"], ["c", "d", "e"], ["f"], ["g", "h"], ["h", "g"], ["i", "i"], [None], ["j", None, "k"]]
    side = lambda: [w for _ in range(rng.randint(0, 4)) for w in rng.choice(phrases)]
    rows = [(i, side(), [w and w.upper() for w in side()]) for i in range(60)] + [(60, ["x", "y"], ["z"]), (61, [], ["z"])]
    dense = spark.createDataFrame(rows, "idx long, src array<string>, tgt array<string>")
    plan = sampling_align.draw_plan(spark, len(rows), 150)
    counts = lambda most: sorted(map(tuple, sampling_align.ngram_counts(plan, dense, len(rows), 3, mapped_bytes=most).collect()))
    got = counts(1 << 20)
    assert got == counts(0) and any(" " in s for s, _, _ in got) and any(" " in t for _, t, _ in got)



def test_lexical_em_by_mapped_tables_is_that_of_joins(spark, monkeypatch):
    rng = random.Random(9)
    rows = [(i, [rng.choice("abcdefgh") for _ in range(rng.randint(0, 6))], [rng.choice("ABCDEF") for _ in range(rng.randint(0, 6))]) for i in range(300)]
    rows.append((300, ["a", None], ["A", None]))
    b = spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>")
    table = lambda **k: {(r["src"], r["tgt"]): r["t"] for r in lexical_em.lexical_em(b, 3, broadcast=0, **k).collect() if r["src"] and r["tgt"]}
    joined = table(mapped=0)
    monkeypatch.setattr(lexical_em, "_FILE_ROWS", 20)
    monkeypatch.setattr(lexical_em, "word_links", None)  # no links are written
    got = table()
    assert got.keys() == joined.keys() and len(got) > 50
    assert all(got[k] == pytest.approx(joined[k], abs=1e-9) for k in got)


def test_aligning_stops_when_draws_bring_nothing_new(spark):
    from termgrain.sources.store import materialize

    total, new = sampling_align.align_until(bitext(spark), 100, 0.5, 6, materialize)
    assert {("b", "B"), ("c", "C")} <= {(r["src"], r["tgt"]) for r in total.collect()} and len(new) < 6


def test_significance_against_a_baseline(spark):
    ref = [f"w{i}" for i in range(9)]
    rows = [(i, s, ref if s == "new" else ref[:3] + ["x"] + ref[4:], ref) for i in range(40) for s in ("old", "new", "same")]
    df = spark.createDataFrame(rows, "sent_id long, system string, hyp array<string>, ref array<string>")
    stats = None
    for name in ("old", "new", "same"):
        own = measures.bleu_stats(df.where(F.col("system") == name)).withColumn("system", F.lit(name))
        stats = own if stats is None else stats.unionByName(own)
    got = {r["system"]: r for r in measures.against(stats, "old", 50).collect()}
    assert got["new"]["bleu"] == 1.0 and got["new"]["p_bootstrap"] == 0 and got["new"]["p_randomization"] < 0.05
    assert got["same"]["p_bootstrap"] == 1 and got["same"]["p_randomization"] == 1 and got["old"]["p_bootstrap"] is None


def test_sizes_and_members_of_draws_by_search_and_without_exchange(spark):
    from bisect import bisect_left

    n, draws = 5000, 4000
    plan = sampling_align.draw_plan(spark, n, draws)
    weights = sampling_align.size_weights(n)
    u = T.md5_number(F.concat(F.lit("7|"), F.col("id").cast("string"), F.lit("|size"))) / F.lit(float(1 << 32))
    asked = {r["id"]: min(1 + bisect_left(weights, r["u"]), 1000) for r in spark.range(draws).select("id", u.alias("u")).collect()}
    assert {r["draw"]: r["size"] for r in plan.collect()} == asked
    assert "filter(" not in plan._jdf.queryExecution().executedPlan().toString()  # no pass over all sizes for each draw
    members = sampling_align.draw_members(plan, n)
    assert "Exchange" not in members._jdf.queryExecution().executedPlan().toString()
    assert members.count() == members.distinct().count() > draws


def test_pairs_of_draws_equal_those_of_the_groups(spark):
    import random

    rng = random.Random(5)
    rows = [(i, [rng.choice("abcdefgh") for _ in range(rng.randint(1, 5))], [rng.choice("STUVWXYZ") for _ in range(rng.randint(0, 5))]) for i in range(90)]
    dense = sampling_align.dense_ids(spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>"))
    plan = sampling_align.draw_plan(spark, 90, 300)
    want = sampling_align.count_pairs(sampling_align.perfect_groups(sampling_align.draw_members(plan, 90), dense))
    got = sampling_align.pair_counts(plan, dense, 90)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) != []
    # what passes to Python is sorted by draw, and no string travels with a draw
    assert got.schema.simpleString() == want.schema.simpleString()


def test_window_types_equal_counted_windows(spark):
    rows = [(1, "en", ["a", "bb", "c", "a", "bb"], "JNSJN"), (2, None, ["a", "bb", "c"], "NNN"), (3, "en", ["a", "bb"], "JN"), (4, "de", [], "")]
    tagged = spark.createDataFrame([(i, i, lang, w, t) for i, lang, w, t in rows], "sent_id long, doc_id long, lang string, tokens array<string>, tags string")
    want = termhood.frequencies(termhood.windows(tagged))
    assert sorted(map(repr, termhood.window_types(tagged).collect())) == sorted(map(repr, want.collect()))


def test_both_ways_of_joining_terms_agree(spark):
    import random

    rng = random.Random(3)
    rows = [(i, None if i == 7 else [rng.choice("abcd") for _ in range(rng.randint(0, 9))]) for i in range(200)]
    sentences = spark.createDataFrame(rows, "sent_id long, tokens array<string>")
    terms = spark.createDataFrame([(t,) for t in ("a b", "b c d", "a b c", "d d d d", "c", "a a a a a a a")], "term_key string")
    plain = lambda df: {r[0]: r[1] for r in df.collect()}
    assert plain(retoken.retokenize(sentences, terms)) == plain(retoken._retokenize_joined(sentences, terms, "tokens", "longest", 6))


def test_pairs_of_one_sentence_meet_without_a_join(spark):
    for df in (sampling_align.association(bitext(spark)), sampling_align.dice(bitext(spark))):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert "sent_id" not in plan.split("LocalRelation")[0].split("LogicalRDD")[0]


def test_context_weights_by_lookup_and_by_join_agree(spark):
    rows = [(1, "en", "of red apple pie in red apple", "SJNNSJN"), (2, "en", "red apple of pie in", "JNSNS"), (3, None, "red apple", "JN"), (4, "de", "pie red apple of", "NJNS")]
    tagged = spark.createDataFrame([(i, i, lang, w.split(), t) for i, lang, w, t in rows], "sent_id long, doc_id long, lang string, tokens array<string>, tags string")
    terms = termhood.termhood(termhood.window_types(tagged))
    looked, joined = (sorted(map(repr, termhood.context_weighted(terms, tagged, most_words=k).collect())) for k in (9, 0))
    assert looked == joined and any(r["weighted"] != round(0.8 * r["score"], 6) for r in termhood.context_weighted(terms, tagged).collect())


def test_containers_that_cannot_be_accepted_change_nothing(spark):
    t = types(spark, [("x", "a b", 2, 10), ("x", "a b c", 3, 4), ("x", "a b c d", 4, 1), ("x", "d a b", 3, 2), ("x", "b c", 2, 3)])
    got = {r["term_key"]: (r["nested_in"], r["f_nested"]) for r in termhood.termhood_accepted(t, 4.0).collect()}
    assert got == {"a b": (1, 4), "a b c": (0, 0), "a b c d": (0, 0), "d a b": (0, 0), "b c": (1, 4)}


def test_draws_look_their_sentences_up(spark):
    import random

    rng = random.Random(6)
    word = lambda c: c + str(int(rng.paretovariate(0.7)) % 40)
    rows = [(i, None if i == 9 else [word("s") for _ in range(rng.randint(0, 6))], [word(rng.choice("st")) for _ in range(rng.randint(0, 6))]) for i in range(150)]
    dense = sampling_align.dense_ids(spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>"))
    plan = sampling_align.draw_plan(spark, 150, 2500)
    joined = sampling_align.pair_counts(plan, dense, 150, mapped_bytes=-1)
    mapped = sampling_align.pair_counts(plan, dense, 150)
    assert sorted(map(tuple, mapped.collect())) == sorted(map(tuple, joined.collect())) != []
    # no exchange but those of the counts and names: sentences went with their draws
    assert "draw" not in [line for line in mapped._jdf.queryExecution().executedPlan().toString().split("\n") if "Exchange" in line].__str__()


def test_best_terms_equal_the_whole_ranking(spark):
    import random

    rng = random.Random(4)
    rows = [(i, rng.choice(["en", "de", None]), [rng.choice("abcde") for _ in range(rng.randint(1, 9))]) for i in range(400)]
    tagged = spark.createDataFrame([(i, i, lang, w, "".join("J" if t == "a" else "N" for t in w)) for i, lang, w in rows], "sent_id long, doc_id long, lang string, tokens array<string>, tags string")
    types = termhood.window_types(tagged)
    for k in (1, 3, 40, 5000):  # few terms: containers take most of a score away, so that others than the first get there
        want = termhood.ranked(termhood.termhood(types)).where(F.col("rank") <= k)
        got = termhood.top_terms(types, k)
        assert sorted(map(repr, got.select(*want.columns).collect())) == sorted(map(repr, want.collect()))


def test_links_are_weighed_in_their_row(spark):
    import random

    from termgrain.operators import lexical_em

    rng = random.Random(8)
    rows = [(i, None if i == 3 else [rng.choice("abcd") for _ in range(rng.randint(0, 6))], [] if i == 4 else [rng.choice("UVWXYZ") for _ in range(rng.randint(0, 6))]) for i in range(120)]
    b = spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>")
    links, table = lexical_em.word_links(b), None
    for _ in range(3):
        table = lexical_em.em_round(links, table).localCheckpoint()
    want = {(r["src"], r["tgt"]): r["t"] for r in table.collect()}
    for most in (lexical_em.BROADCAST_TABLE, 5):  # looked up, and joined
        got = {(r["src"], r["tgt"]): r["t"] for r in lexical_em.lexical_em(b, 3, most).collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)


def test_no_links_are_written_for_a_small_table(spark, monkeypatch):
    from termgrain.operators import lexical_em

    monkeypatch.setattr(lexical_em, "word_links", lambda *_: 1 / 0)
    b = spark.createDataFrame([(1, ["a", "b"], ["A", "B"]), (2, ["a"], ["A"])], "sent_id long, src array<string>, tgt array<string>")
    assert lexical_em.lexical_em(b, 2).count() == 6


def test_no_draw_size_is_left_out(spark, monkeypatch):
    n, draws = 5000, 60_000
    k = [-1 / (k * math.log1p(-k / n)) for k in range(1, n)]
    total, at, weights = sum(k), 0.0, []
    for w in k:
        at += w / total
        weights.append(round(at, 12))
    monkeypatch.setattr(sampling_align, "SIZES_AT_ONCE", 700)  # several blocks
    u = T.md5_number(F.concat(F.lit("7|"), F.col("id").cast("string"), F.lit("|size"))) / F.lit(float(1 << 32))
    asked = {r["id"]: min(1 + sum(c < r["u"] for c in weights) if r["u"] > weights[30] else 1 + sum(c < r["u"] for c in weights[:31]), n - 1) for r in spark.range(draws).select("id", u.alias("u")).collect()}
    assert max(asked.values()) > 2000
    got = sampling_align.draw_plan(spark, n, draws, largest=None)
    assert {r["draw"]: r["size"] for r in got.collect()} == asked
    assert sampling_align.size_blocks(n)[1] == pytest.approx(1 + sum(1 - c for c in weights), rel=1e-9)
    for few in (0, 1, 2):
        assert {r["size"] for r in sampling_align.draw_plan(spark, few, 5, largest=None).collect()} == {1}
        assert sampling_align.draws_for(few, largest=None) == sampling_align.draws_for(few)


def test_columns_of_target_words_equal_the_whole_table(spark, monkeypatch):
    import random

    from termgrain.operators import lexical_em, vectors

    rng = random.Random(9)
    word = lambda c: c + str(int(rng.paretovariate(0.6)) % 90)
    rows = [(i, [word("s") for _ in range(rng.randint(0, 8))] + ["<none>"] * (i == 5), [word(rng.choice("st")) for _ in range(rng.randint(0, 8))]) for i in range(300)]
    b = spark.createDataFrame(rows, "sent_id long, src array<string>, tgt array<string>").repartition(3)
    plain = lambda t: {(r["src"], r["tgt"]): r["t"] for r in t.collect()}
    made = vectors.column_counts
    for rounds in (1, 2, 4):
        want = plain(lexical_em.lexical_em(b, rounds))
        for links in (1 << 20, 40):  # words' links together, and a word's sentences one after the other
            monkeypatch.setattr(lexical_em, "column_counts", lambda *a, links=links: made(*a, links=links))
            monkeypatch.setattr(vectors, "_FILE_WORDS", 500 if links == 40 else 1 << 22)
            for least in (0.0, 0.2):
                got = plain(lexical_em.lexical_em_columns(b, rounds, least))
                assert all(abs(got.get(k, least) - t) < 1e-9 if t >= least else k not in got or t > least - 1e-9 for k, t in want.items()) and got.keys() <= want.keys()
                assert least or len(got) == len(want)
    with_null = b.unionByName(spark.createDataFrame([(900, ["s1", None], ["t1"]), (901, None, ["t2"]), (902, ["s2"], None)], b.schema))
    assert plain(lexical_em.lexical_em_columns(with_null, 2)) == plain(lexical_em.lexical_em(with_null, 2))


def test_no_table_of_pairs_is_stored(spark, sf, monkeypatch):
    from termgrain.operators import lexical_em
    from termgrain.plans import align_queries

    monkeypatch.setattr(lexical_em, "lexical_em", lambda *_: 1 / 0)
    got = {r["method"]: (r["pairs"], r["right_pairs"]) for r in align_queries.q_compare_aligners(spark, sf).collect()}
    assert got == {"sampling": (9, 5), "lexical EM": (2, 2)}  # as with tables
