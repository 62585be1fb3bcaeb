"""Miners on Spark: the worked example, agreement of all variants, measures, rules and degenerate input."""

from fractions import Fraction

import pytest
from pyspark.sql import functions as F

from tests.conftest import DATA
from twoscan.baselines import levelwise, others
from twoscan.functions.basketize import clean_baskets, filter_baskets, merge_baskets, to_baskets, validate_pairs
from twoscan.functions.exact import percent
from twoscan.experiments import runs
from twoscan.operators import checks, measures, merge, parallel, phase1, postprocess, recount, rules
from twoscan.operators.chunking import ChunkPlan
from twoscan.operators.miner import approximate_mine, first_scan_plan, two_scan_mine
from twoscan.plans import planner
from twoscan.queries import QUERIES, SKEW
from twoscan.sources import files
from twoscan.workloads import WORKLOADS, tiny_baskets

HALF = Fraction(1, 2)
SETS = {("A",): 4, ("B",): 3, ("D",): 3, ("A", "B"): 3, ("A", "D"): 3, ("B", "D"): 2, ("A", "B", "D"): 2}


def answer(result):
    return {tuple(r["itemset"]): r["cnt"] for r in result.itemsets.collect()}


@pytest.fixture(scope="module")
def brands(spark):
    return WORKLOADS["order_brands"].baskets(spark, f"{DATA}/sf0.001")


@pytest.fixture(scope="module")
def truth(brands):
    return answer(levelwise.mine(brands, percent("0.75"), "bitfield"))


def test_worked_example(spark):
    # The published list leaves out BD, which is in two of four baskets and a subset of the listed ABD, and its rule.
    got = two_scan_mine(tiny_baskets(spark), HALF, ChunkPlan.sequential(2))
    assert answer(got) == SETS and got.scans == 1
    report = measures.prune_report(got.pool).first()
    assert (report["pool"], report["resolved"], report["dropped"], report["open"]) == (15, 7, 8, 0)
    for how in (rules.rules_exhaustive, rules.rules_growing):
        found = {("".join(r["antecedent"]), "".join(r["consequent"])) for r in how(got.itemsets, "0.8", 4).collect()}
        assert found == {("B", "A"), ("D", "A"), ("BD", "A")}


def test_exact_bound_keeps_what_the_printed_rule_drops(spark):
    rows = [(i, ["x", "y"] if i in (1, 2, 4) else ["y"]) for i in range(1, 7)]
    df = spark.createDataFrame(rows, "tid bigint, items array<string>")
    for bound, there in (("exact", True), ("printed", False)):
        got = two_scan_mine(df, HALF, ChunkPlan.sequential(2), bound=bound)
        assert (("x",) in answer(got)) is there


PLANS = [ChunkPlan.single(), ChunkPlan.by_split(), ChunkPlan.sequential(7), ChunkPlan.random_extents(5, 20), ChunkPlan.random_rows(5, 3), ChunkPlan.round_robin(4)]


@pytest.mark.parametrize("plan", PLANS, ids=lambda p: p.mode)
def test_every_plan_gives_the_answer(brands, truth, plan):
    got = two_scan_mine(brands, percent("0.75"), plan)
    assert answer(got) == truth and got.scans <= 2
    assert checks.open_subsets(got.itemsets).count() == 0
    assert checks.pool_bound(got.local).first()["holds"]
    accuracy = measures.pool_accuracy(got.pool, got.itemsets).first()
    assert accuracy["false_negatives"] == 0 and accuracy["recall"] == 1
    if plan.mode == "single":
        assert got.scans == 1 and accuracy["false_positives"] == 0


@pytest.mark.parametrize("strategy", ["kernel", "kernel_flat", "bitmap_sql", "join_count"])
def test_every_recount_gives_the_answer(brands, truth, strategy):
    got = two_scan_mine(brands, percent("0.75"), ChunkPlan.sequential(9), strategy=strategy)
    assert answer(got) == truth and got.scans == 2


@pytest.mark.parametrize("kind", ["array", "bits"])
def test_every_list_form_gives_the_answer(brands, truth, kind):
    assert answer(two_scan_mine(brands, percent("0.75"), ChunkPlan.sequential(3), tids=kind)) == truth


def test_baselines_agree(spark, brands, truth):
    assert answer(levelwise.mine(brands, percent("0.75"), "hashtree")) == truth
    assert answer(others.mine_one_extension(brands, percent("0.75"))) == truth
    assert answer(others.mine_encoded(brands, percent("0.75"))) == truth
    assert answer(others.mine_mllib(brands, percent("0.75"))) == truth
    assert answer(parallel.mine_parallel(brands, percent("0.75"), 3, 2)) == truth
    assert answer(others.mine_enumerated(tiny_baskets(spark), HALF)) == SETS


def test_approximate_answer_encloses_the_truth(brands, truth):
    rows = {tuple(r["itemset"]): r for r in approximate_mine(brands, percent("0.75"), ChunkPlan.sequential(9)).itemsets.collect()}
    for s, n in truth.items():
        assert rows[s]["cnt_low"] <= n <= rows[s]["cnt_high"]
        assert not rows[s]["exact"] or rows[s]["cnt_low"] == n


def test_absolute_threshold_and_length_limit(brands):
    got = two_scan_mine(brands, min_count=60)
    assert got.min_count == 60 and min(answer(got).values()) >= 60
    short = two_scan_mine(brands, percent("0.75"), max_len=1)
    assert short.truncated and max(map(len, answer(short))) == 1
    with pytest.raises(ValueError):
        two_scan_mine(brands)
    with pytest.raises(RuntimeError):
        two_scan_mine(brands, percent("0.75"), max_pool=3).itemsets.count()


def test_rules_agree_and_single_consequents(spark, brands):
    got = two_scan_mine(brands, percent("0.75"))
    key = lambda d: sorted((tuple(r["antecedent"]), tuple(r["consequent"]), r["cnt"]) for r in d.collect())
    a, b = rules.rules_exhaustive(got.itemsets, "0.1", got.n_baskets), rules.rules_growing(got.itemsets, "0.1", got.n_baskets)
    assert key(a) == key(b) and key(a)
    one = rules.rules_growing(got.itemsets, "0.1", got.n_baskets, max_consequent=1)
    assert key(one) == [r for r in key(a) if len(r[1]) == 1]


def test_maximal_and_closed(spark):
    got = two_scan_mine(tiny_baskets(spark), HALF)
    assert {tuple(r[0]) for r in postprocess.maximal(got.itemsets).select("itemset").collect()} == {("A", "B", "D")}
    assert {tuple(r[0]) for r in postprocess.closed(got.itemsets).select("itemset").collect()} == {("A",), ("A", "B"), ("A", "D"), ("A", "B", "D")}
    assert postprocess.holding(got.itemsets, "B", "D").count() == 2 and postprocess.without(got.itemsets, "A").count() == 3


def test_degenerate_tables(spark):
    shape = "tid bigint, items array<string>"
    empty = spark.createDataFrame([], shape)
    assert answer(two_scan_mine(empty, HALF)) == {}
    assert answer(two_scan_mine(empty, HALF, ChunkPlan.sequential(3))) == {}
    assert answer(levelwise.mine(empty, HALF)) == {}
    one = spark.createDataFrame([(1, ["a", "a", None, "b"])], shape)
    assert answer(two_scan_mine(one, Fraction(1), ChunkPlan.sequential(5))) == {("a",): 1, ("b",): 1, ("a", "b"): 1}
    assert clean_baskets(one).first()["items"] == ["a", "b"]
    two = spark.createDataFrame([(1, ["a"]), (2, [])], shape)
    assert answer(two_scan_mine(two, Fraction(1))) == {} and two_scan_mine(two, HALF).n_baskets == 2
    nothing = two_scan_mine(tiny_baskets(spark), Fraction(1), ChunkPlan.sequential(2))
    assert answer(nothing) == {("A",): 4} and nothing.scans == 1


def test_baskets_from_pairs(spark):
    pairs = spark.createDataFrame([(1, "b"), (1, "a"), (1, "b"), (2, None), (None, "a")], "tid bigint, item string")
    assert [(r["tid"], r["items"]) for r in to_baskets(pairs).collect()] == [(1, ["a", "b"])]
    assert validate_pairs(pairs).first().asDict() == {"rows": 5, "null_tids": 1, "null_items": 1, "repeats": 1}
    kept = filter_baskets(to_baskets(pairs), only=["a"], least=1).first()
    assert kept["items"] == ["a"]


def test_chunk_sizes_of_plans(spark, brands):
    total = brands.count()
    for plan in PLANS[2:]:
        sizes = [r["count"] for r in plan.assign(brands).groupBy("chunk_id").count().collect()]
        assert sum(sizes) == total and len(sizes) == plan.n
    assert max(sizes) - min(sizes) <= 1  # round robin
    pos = [r[0] for r in ChunkPlan.sequential(3).assign(brands).orderBy("tid").select("pos").collect()]
    assert pos == list(range(total))


def test_pool_grows_with_chunks_and_random_order_tames_skew(spark):
    from twoscan.experiments.runs import pool_by_chunks
    from twoscan.queries import skew_rows

    rows = pool_by_chunks(WORKLOADS["order_brands"].baskets(spark, f"{DATA}/sf0.01"), "0.75", (2, 10, 30))
    assert [r["pool"] for r in rows] == [325, 469, 2331] and [r["largest"] for r in rows] == [325, 355, 626]
    by = {(r["dealt"], r["n"]): r["pool"] for r in skew_rows(spark, f"{DATA}/sf0.01", (5, 10)).collect()}
    # Whole texts at 60 %; the SQL of skew_sweep gives the same.
    assert by["sequential", 5] == 2959 and by["random", 5] < by["sequential", 5] / 2 and by["random", 10] < by["sequential", 10] / 2


def test_comparisons_fall_below_level_wise_and_scans_too(spark):
    from twoscan.experiments.runs import SHAPES, synth

    baskets = synth(spark, SHAPES["T10.I4"], 2000)
    base = levelwise.mine(baskets, percent("1"), "hashtree")
    ours = two_scan_mine(baskets, percent("1"), ChunkPlan.single(), count_steps=True)
    assert answer(ours) == answer(base)
    assert ours.scans < base.scans
    late = sum(p.compares for p in base.levels if p.k >= 3)
    assert 0 < measures.first_scan_compares(ours.local, 3) < late < base.subset_tests < base.word_compares
    kept = {r["k"]: r["kept"] for r in measures.level_profile(ours.local).collect() if r["kept"]}
    assert kept == {p.k: p.kept for p in base.levels if p.kept}


def test_planner():
    assert planner.choose_tids(1000, 10, 1000) == "bits" and planner.choose_tids(1000, 1000, 10**6) == "array"
    plan = planner.memory_plan(2 << 30, 20, 1000, 10**9)
    assert plan.chunk_rows == (1 << 30) // 80 and plan.chunks == -(-(10**9) // plan.chunk_rows)
    assert planner.recount_rounds(10) == 1 and planner.recount_rounds(10**7) == 5
    assert planner.task_budget(1 << 20) == ((1 << 19) // 4, 1 << 18)


def test_exchange_sends_sets_and_counts_only(spark, brands):
    got = parallel.mine_parallel(brands, percent("0.75"), 4)
    r = parallel.exchange_volume(got, 4).first()
    assert r["count_rows_all"] == 4 * r["count_rows_owner"] and r["set_rows"] >= 3 * r["pool"]


def test_bounds_of_local_rows(spark, brands):
    placed = ChunkPlan.sequential(4).assign(brands)
    local = phase1.mine_chunks(placed, percent("0.75"))
    t = merge.chunk_totals(local)
    assert t.chunks == 4 and t.baskets == brands.count()
    assert local.where("itemset IS NOT NULL").agg(F.min(F.col("local_count") - F.col("chunk_min"))).first()[0] >= 0


def test_document_queries_read_whole_texts(spark, tmp_path):
    letters = lambda n: f"{n:04d}".translate(str.maketrans("0123456789", "abcdefghij"))
    texts = [(i, " ".join(letters(45 * i + j) for j in range(45)) + " late later" * (i % 5 > 0), "en") for i in range(100)]
    spark.createDataFrame(texts, "doc_id bigint, text string, lang string").coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    seen = 0
    for name in QUERIES:
        if name.startswith(("frequent_docs", "levelwise_docs")):
            assert {r["itemset"]: r["cnt"] for r in QUERIES[name](spark, str(tmp_path)).collect()} == {"late": 80, "later": 80, "late|later": 80}, name
        elif name.startswith("rules_docs"):
            assert {(r["antecedent"], r["consequent"]) for r in QUERIES[name](spark, str(tmp_path)).collect()} == {("late", "later"), ("later", "late")}
        else:
            continue
        seen += 1
    assert seen == 4
    assert {(r["n"], r["pool"]) for r in QUERIES["skew_sweep"](spark, str(tmp_path)).where("n <= 10").collect()} >= {(5, 3), (10, 3)}


def test_skew_sweep_has_all_chunk_counts():
    assert SKEW == (5, 10, 15, 20, 25, 30)


def test_batched_baseline_equals_the_tree(spark, brands, truth):
    assert answer(levelwise.mine(brands, percent("0.75"), "batched")) == truth
    names = WORKLOADS["docs_full"].baskets(spark, f"{DATA}/sf0.001")
    for pct in ("60", "45"):
        assert answer(levelwise.mine(names, percent(pct), "batched")) == answer(two_scan_mine(names, percent(pct), ChunkPlan.single()))


def test_repeated_identifiers_are_baskets_of_their_own(spark):
    # Three baskets share one identifier; {a, b} is in two of them.
    df = spark.createDataFrame([(0, ["a", "b"]), (0, ["a", "b"]), (0, ["a"])], "tid bigint, items array<string>").coalesce(1)
    pool = spark.createDataFrame([(["a"], 1), (["a", "b"], 2)], "itemset array<string>, k int")
    want = {("a",): 3, ("a", "b"): 2}
    for how in ("kernel", "kernel_flat", "kernel_arrays", "join_count"):
        assert {tuple(r["itemset"]): r["cnt"] for r in recount.count_candidates(df, pool, how).collect()} == want, how
    rounds = recount.count_candidates(df, pool, most_pool=1)
    assert {tuple(r["itemset"]): r["cnt"] for r in rounds.collect()} == want
    assert recount.rounds_for(pool, 1) == 2


def test_splits_are_cut_by_the_memory_they_may_take(brands, truth):
    whole = two_scan_mine(brands.coalesce(1), percent("0.75"))
    cut = two_scan_mine(brands.coalesce(1), percent("0.75"), task_memory=16_000)  # 2,000 occurrences a chunk
    assert answer(whole) == answer(cut) == truth
    sizes = [r["chunk_size"] for r in cut.local.where("itemset IS NULL").collect()]
    assert whole.local.where("itemset IS NULL").count() == 1 and len(sizes) > 2 and sum(sizes) == cut.n_baskets
    assert len({r["chunk_id"] for r in cut.local.where("itemset IS NULL").collect()}) == len(sizes)
    plan = planner.fitting(ChunkPlan.sequential(1), brands, 16_000)
    assert plan.n >= len(sizes) - 1 and answer(two_scan_mine(brands, percent("0.75"), plan)) == truth


def test_chunks_of_files_have_no_shuffle(spark, brands, truth, tmp_path):
    path = str(tmp_path / "extents")
    files.write_extents(brands.coalesce(2), path, 100)
    baskets, chunks = spark.read.parquet(path), files.extent_chunks(spark, path, 4, seed=5)
    assert sum(c.count() for c in chunks) == brands.count() and len(chunks) == 4
    plan = first_scan_plan(baskets, percent("0.75"), ChunkPlan.by_split(), extents=chunks)
    assert "Exchange" not in plan._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("simple"))
    got = two_scan_mine(baskets, percent("0.75"), extents=chunks)
    assert answer(got) == truth and got.local.where("itemset IS NULL").count() == 4
    few = files.extent_chunks(spark, path, 1000)
    assert 4 < len(few) < 1000
    assert files.extent_rows(spark, path).agg(F.max("rows")).first()[0] <= 100


def test_hashed_fields_are_an_approximate_form(brands, truth):
    got = two_scan_mine(brands, percent("0.75"), ChunkPlan.sequential(2), tids="hashbits", width=1 << 16)
    assert got.approximate and answer(got) == truth  # wide fields: no two positions of a chunk meet
    narrow = two_scan_mine(brands, percent("0.75"), ChunkPlan.sequential(2), tids="hashbits", width=600)
    assert narrow.approximate and set(answer(narrow).items()) <= set(truth.items())  # sets may be missing, counts are exact
    estimates = approximate_mine(brands, percent("0.75"), ChunkPlan.sequential(2), tids="hashbits", width=1 << 16)
    assert estimates.approximate and estimates.itemsets.where("exact").count() == 0
    assert not two_scan_mine(brands, percent("0.75")).approximate


def test_explosive_baskets_fail_loudly(spark):
    words = WORKLOADS["conv_words"].baskets(spark, f"{DATA}/sf0.01")
    with pytest.raises(Exception, match="more than 5000 locally frequent itemsets"):
        two_scan_mine(words, percent("30"), ChunkPlan.single(), max_local_sets=5000)


def test_scans_read_each_basket_so_often(spark, brands):
    for plan, want in ((ChunkPlan.by_split(), 2), (ChunkPlan.sequential(1), 1)):
        placed = brands if plan.mode == "by_split" else plan.assign(brands)
        before = measures.input_read(spark)[1]
        got = two_scan_mine(placed.repartition(3) if plan.mode == "by_split" else placed, percent("0.75"), plan)
        n = got.itemsets.count()
        assert n and got.scans <= want
        assert measures.input_read(spark)[1] - before >= got.scans * got.n_baskets


def test_experiments_keep_the_published_shape(spark):
    sweep = runs.support_sweep(runs.synth(spark, runs.SHAPES["T10.I4"], 2000), ("2", "1"), 4)
    assert [r["sets"] for r in sweep] == sorted(r["sets"] for r in sweep) and all(r["one_scans"] == 1 and r["many_scans"] <= 2 for r in sweep)
    reads = runs.reads(runs.synth(spark, runs.SHAPES["T20.I6"], 1000), "T20.I6", ("2", "90"), 4)
    assert reads[0]["gain"] > 0 and reads[1]["scans"] == reads[1]["level_scans"] == 1  # nothing frequent: both read once
    scale = runs.scale_up(spark, runs.SHAPES["T5.I2"], (500, 1000), "2", 500)
    assert set(scale["two_scan"]) == {500, 1000} and scale["two_scan"][500] == 1
    rows = runs.length_up(spark, 5000, (5, 10), (100, 50), 2)
    assert len(rows) == 4 and all(r["scans"] <= 2 for r in rows)
    pools = runs.pool_by_chunks(runs.synth(spark, runs.SHAPES["T10.I4"], 2000), "1", (1, 4))
    assert pools[0]["pool"] < pools[1]["pool"] and pools[0]["pool_2"] < pools[0]["pool"]


def test_comparisons_are_counted_as_they_happen(spark):
    from twoscan.queries import compare_rows

    rows = compare_rows(runs.synth(spark, runs.SHAPES["T10.I4"], 1500), "T10.I4", ("1.5", "1"), 3)
    by = {(r[1], r[2]): r[3:] for r in rows}
    assert by["1", "two_scan_3"][1] < by["1", "level_wise"][1] and by["1", "two_scan_3"][0] > by["1.5", "two_scan_3"][0]


def test_scan_counts_place_baskets_once_and_leave_none(spark, monkeypatch):
    """Both numbers of chunks read the same numbered baskets, which go when their scans are counted."""
    from twoscan import queries, session
    from twoscan.operators import chunking

    monkeypatch.setattr(queries, "_SCAN_CASES", {"order_brands": ("order_brands", "0.5")})
    made, stage = [], chunking.stage
    monkeypatch.setattr(chunking, "stage", lambda df, tag: made.append(tag) or stage(df, tag))
    before = set(session._staged)
    rows = {r["method"]: r["scans"] for r in queries._scan_rows(spark, f"{DATA}/sf0.001").collect()}
    assert set(rows) == {"two_scan_1", "two_scan_10", "level_wise"} and rows["two_scan_1"] == 1
    assert made == ["ranges"]
    assert not [p for p in set(session._staged) - before if "/ranges-" in p or "/baskets-" in p]


def test_baskets_of_lists_are_those_of_pairs_and_move_no_row_per_item(spark, tmp_path):
    rows = [(1, "b a b"), (1, "C a"), (2, None), (3, "12 ."), (None, "a"), (4, "é Zz zz"), (1, "b a b"), (5, " ".join(f"w{chr(97 + i % 26)}" for i in range(300)))]
    spark.createDataFrame(rows, "doc_id bigint, text string").write.parquet(f"{tmp_path}/documents.parquet")
    docs = WORKLOADS["docs_full"]
    got = docs.baskets(spark, str(tmp_path), staged=False)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, to_baskets(docs.pairs(spark, str(tmp_path))).collect()))
    assert "Generate" not in got._jdf.queryExecution().toString()
    odd = spark.createDataFrame([(1, ["b", None, "a"]), (1, ["c", "a"]), (2, [None]), (3, None), (None, ["a"])], "tid bigint, items array<string>")
    assert [tuple(r) for r in merge_baskets(odd).collect()] == [(1, ["a", "b", "c"])]


def test_one_chunk_is_read_as_it_is(spark, brands, truth):
    """Neither a shuffle nor a sort of all baskets, and no cut by memory: the plan asks for one chunk."""
    for plan in (ChunkPlan.single(), ChunkPlan.sequential(1)):
        placed = plan.assign(brands.repartition(3).localCheckpoint())
        text = first_scan_plan(placed, percent("0.75"), plan, 1000)._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in text and "FlatMapGroups" not in text and "hashpartitioning(chunk_id" not in text and "Sort" not in text
    got = two_scan_mine(brands, percent("0.75"), ChunkPlan.sequential(1))
    assert got.scans == 1 and got.local.where("itemset IS NULL").count() == 1
    assert {tuple(r["itemset"]): r["cnt"] for r in got.itemsets.collect()} == truth
