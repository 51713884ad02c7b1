import duckdb
import pytest
from pyspark.sql import functions as F

from sharebatch.functions.sqlfront import conjuncts, parse_batch
from sharebatch.operators import sharing as S
from sharebatch.operators.blackbox import shared_map_udf, shared_reduce_udf
from sharebatch.operators.relational import as_of, interval_join, salted_count
from sharebatch.plans import workloads as W
from sharebatch.plans.containment import contains, fold_contained, implies
from sharebatch.plans.costmodel import CostParams
from sharebatch.plans.jobs import JobBatch, JobSpec, MapSpec, Matches, ReduceSpec, common_conjuncts, partition_by_input, sharing_level
from sharebatch.plans.metrics import count_nodes, input_scans, plan_text
from sharebatch.plans.runtime import POLICIES, SOURCES, plan_batch, run_concurrently, run_groups
from sharebatch.plans.stats import file_bytes, sample_files, signature_histogram
from sharebatch.sources.tables import table


def rows(df):
    return sorted(((r["job_id"], r["key"], r["agg"]) for r in df.collect()), key=str)


def oracle(jobs, sf, name="lineitem"):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{sf}/{name}.parquet')")
    return sorted(con.execute(JobBatch.of(list(jobs)).to_sql(name)).fetchall(), key=str)


@pytest.mark.parametrize("pair", ["E1", "E2", "E3", "E3k", "E4", "E5", "E6"])
def test_shared_equals_alone(spark, sf, pair):
    df, jobs = table(spark, sf, "lineitem"), W.example_pair(pair)
    want = oracle(jobs, sf)
    assert rows(S.run_separately(df, jobs)) == want
    assert rows(S.run_separately(df, jobs, combine=False)) == want
    assert rows(S.share_scan(df, jobs)) == want
    assert rows(S.share_scan(df, jobs, combine=False)) == want
    assert rows(S.build_group(df, jobs)) == want
    if sharing_level(*jobs) == "output":
        assert rows(S.share_output(df, jobs)) == want
        assert rows(S.share_output(df, jobs, combine=False)) == want
        assert rows(S.share_filtered_agg(df, jobs)) == want


def test_levels_and_choice():
    level = {n: sharing_level(*W.example_pair(n)) for n in ("E1", "E2", "E3", "E3k", "E5", "E6")}
    assert level == {"E1": "scan", "E2": "output", "E3": "map", "E3k": "output", "E5": "output", "E6": "map"}
    assert S.strategy_for(W.example_pair("E3")) == "grouping_sets"
    assert S.strategy_for(list(W.ratio_series("G1"))) == "key_filters"
    common, rest = common_conjuncts(W.example_pair("E4"))
    assert common == ("l_quantity > 10",) and rest == {1: ("l_linenumber < 5",), 2: ("l_quantity < 40",)}
    a, b = W.example_pair("E1")
    assert sharing_level(a, JobSpec(9, "", MapSpec("x"), ReduceSpec(), "other")) == "none"
    assert set(partition_by_input([a, b, JobSpec(9, "", MapSpec("x"), ReduceSpec(), "other")])) == {"lineitem", "other"}
    with pytest.raises(ValueError):
        JobBatch.of([a, a])


def test_edge_semantics(spark):
    df = spark.createDataFrame([(1, 10, "a"), (None, 20, None), (2, None, "a"), (1, 5, "b"), (1, 5, "b")], "k int, v int, s string")
    jobs = [
        JobSpec(1, "", MapSpec("k", "v", ("v > 4",), "int"), ReduceSpec("sum")),  # null predicate is false
        JobSpec(2, "", MapSpec("k", "v", (), "int"), ReduceSpec("count")),  # null value is not counted
        JobSpec(3, "", MapSpec("k", "v", ("v > 1000",), "int"), ReduceSpec("avg")),  # accepts nothing: no row
        JobSpec(4, "", MapSpec("k", "v", (), "int"), ReduceSpec("min")),
    ]
    want = rows(S.run_separately(df, jobs))
    assert (1, None, 20.0) in want and (2, "2", 0.0) in want and (4, "2", None) in want and not any(r[0] == 3 for r in want)
    for plan in (S.share_scan, S.share_output, S.share_filtered_agg):
        assert rows(plan(df, jobs)) == want
    assert rows(S.share_output(df, jobs, combine=False)) == want
    mixed = [*jobs, JobSpec(5, "", MapSpec("s", "v", ("v > 4",)), ReduceSpec("max"))]
    assert rows(S.share_scan(df, mixed)) == rows(S.run_separately(df, mixed))


def test_more_jobs_than_bits(spark):
    df = spark.createDataFrame([(i % 7, i) for i in range(200)], "k int, v int")
    jobs = [JobSpec(i, "", MapSpec("k", "v", (f"v > {i * 2}",), "int"), ReduceSpec("sum")) for i in range(1, 71)]
    assert rows(S.share_output(df, jobs)) == rows(S.share_scan(df, jobs))


def test_merged_emissions_keep_multisets(spark):
    df = spark.createDataFrame([(1,)], "id int")
    x = F.struct(F.lit("x").alias("k"), F.lit(1).alias("v"))
    merged = S.merge_emissions(df, [(0, F.array(x, x)), (1, F.array(x))])
    assert count_nodes(merged, "Exchange") == 0 and count_nodes(merged, "Union") == 0
    assert sorted((r["occ"], r["mask"]) for r in merged.collect()) == [(1, 3), (2, 1)]


def test_black_boxes(spark):
    df = spark.createDataFrame([("a b a",), ("b",), ("",)], "text string")
    twice = lambda row: [(w, 1) for w in row["text"].split()]
    once = lambda row: [(w, 10) for w in sorted(set(row["text"].split()))]
    jobs = [
        JobSpec(1, "", MapSpec("k", emit=twice), ReduceSpec(reduce=(0, lambda s, v: s + v))),
        JobSpec(2, "", MapSpec("k", emit=once), ReduceSpec(reduce=(0, lambda s, v: max(s, v)))),
        JobSpec(3, "", MapSpec("k", emit=twice), ReduceSpec(reduce=(0, lambda s, v: s + 2 * v))),
    ]
    assert sharing_level(jobs[0], jobs[1]) == "scan"
    assert rows(shared_reduce_udf(shared_map_udf(df, jobs, ["text"]), jobs)) == [(1, "a", 2.0), (1, "b", 2.0), (2, "a", 10.0), (2, "b", 10.0), (3, "a", 4.0), (3, "b", 4.0)]


def test_plan_shapes(spark, sf):
    df = table(spark, sf, "lineitem")
    for jobs, plan in ((W.example_pair("E1"), S.share_scan), (W.example_pair("E2"), S.share_filtered_agg)):
        assert input_scans(plan(df, jobs)) == 1
        assert input_scans(S.run_separately(df, jobs)) == 2
        assert count_nodes(plan(df, jobs), "Exchange") == 1
    free = S.share_scan(df, W.example_pair("E1"), combine=False)
    assert count_nodes(free, "Exchange") == 1
    text = plan_text(S.share_scan(df, W.example_pair("E1")))
    assert "PushedFilters: [Or(" in text
    read = text[text.index("ReadSchema") :].split("\n")[0]
    assert "l_discount" not in read and "l_quantity" in read


def test_mixed_group_shares_output_in_one_scan_and_exchange(spark, sf):
    df, jobs = table(spark, sf, "lineitem"), W.mixed_batch()
    assert S.strategy_for(jobs) == "hybrid" and len(S.by_signature(jobs)) == 3
    for combine in (True, False):
        plan = S.share_hybrid(df, jobs, combine)
        assert input_scans(plan) == 1 and count_nodes(plan, "Exchange") == 1
        assert rows(plan) == oracle(jobs, sf)
    # tuples before the exchange: one for each signature and row, not one for each job
    assert S.mask_signatures(df, jobs).count() < S.tag_tuples(df, jobs).count() / 2
    wide = [JobSpec(i, "", MapSpec("l_linenumber", "1", (f"l_quantity > {i % 40}",), "int"), ReduceSpec("count")) for i in range(1, 71)]
    few = [*wide, JobSpec(99, "", MapSpec("l_returnflag", "l_linenumber", ("l_quantity > 45",)), ReduceSpec("max"))]
    assert rows(S.share_hybrid(df, few)) == rows(S.share_scan(df, few))


@pytest.mark.parametrize("source", SOURCES)
def test_planning_reads_no_column_that_jobs_do_not_name(spark, sf, source):
    df, jobs = table(spark, sf, "lineitem"), W.mixed_batch()
    about = {"history": {"ratios": {jobs[0].label: 0.5}}, "syntax": {"bounds": {"l_quantity": (1.0, 50.0)}}}.get(source, {})
    planned = plan_batch(df, jobs, CostParams(m=16, fan_in=64), source=source, **about)
    assert planned.input_bytes == file_bytes(df) > 0
    assert sorted(i for g in planned.grouping.groups for i in g) == sorted(j.job_id for j in jobs)
    text = plan_text(signature_histogram(df, jobs))
    read = text[text.index("ReadSchema") :].split("\n")[0]
    assert text.count("FileScan") == 1 or text.count("Scan parquet") >= 1
    assert "l_quantity" in read and not any(c in read for c in ("l_discount", "l_tax", "l_orderkey", "l_shipdate"))


def test_sampled_files_stand_for_all(spark, tmp_path):
    spark.range(4000).selectExpr("id % 7 AS k", "id AS v").repartition(40).write.parquet(str(tmp_path / "t"))
    df = spark.read.parquet(str(tmp_path / "t"))
    part, share = sample_files(df, 0.1)
    assert len(part.inputFiles()) == 4 and abs(share - 0.1) < 0.05
    jobs = [JobSpec(i, "", MapSpec("k", "v", (f"v > {i * 1000}",), "int"), ReduceSpec("sum")) for i in range(1, 4)]
    exact = plan_batch(df, jobs, CostParams(), source="scan")
    rough = plan_batch(df, jobs, CostParams(), source="sample", sample_share=0.1)
    for a, b in zip(exact.stats, rough.stats, strict=True):
        assert abs(a.ratio - b.ratio) < 0.3 * a.ratio


def test_containment():
    e5 = W.example_pair("E5")
    assert contains(e5[1], e5[0]) and not contains(e5[0], e5[1])
    assert fold_contained(e5) == {2: [2, 1]}
    assert implies(("x between 3 and 5",), ("x > 2", "x <= 5")) and not implies(("x >= 2",), ("x > 2",))
    assert implies(("x in (1, 2)",), ("x in (1,2,3)",)) and not implies(("x in (1, 4)",), ("x in (1,2,3)",))
    assert implies((Matches("w", "^abc"),), (Matches("w", "^ab"),)) and not implies((Matches("w", "abc"),), (Matches("w", "^ab"),))
    assert implies(("x > 2", "x < 4", "y = 1"), ("x between 2 and 4",))


@pytest.mark.parametrize("policy", POLICIES)
def test_policies_give_the_same_results(spark, sf, policy):
    df, jobs = table(spark, sf, "lineitem"), W.mixed_batch()
    planned = plan_batch(df, jobs, CostParams(m=16, fan_in=64), policy)
    assert sorted(i for g in planned.grouping.groups for i in g) == sorted(j.job_id for j in jobs)
    assert rows(run_groups(df, jobs, planned.grouping)) == oracle(jobs, sf)


def test_groups_run_concurrently(spark, sf):
    df, jobs = table(spark, sf, "lineitem"), W.mixed_batch()
    planned = plan_batch(df, jobs, CostParams(m=16, fan_in=64), "segments")
    assert len(run_concurrently(df, jobs, planned.grouping)) == len(planned.grouping.groups)


def test_sql_front_end(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("lineitem")
    assert conjuncts("a between 1 and 2 AND (b = 1 or c = 'x and y') and d > 3") == ("a between 1 and 2", "(b = 1 or c = 'x and y')", "d > 3")
    batch = parse_batch(spark, ["select l_returnflag, count(*) as n from lineitem where l_quantity > 10 group by l_returnflag", "SELECT l_returnflag, sum(l_linenumber) FROM lineitem GROUP BY l_returnflag"])
    assert [j.map.where for j in batch] == [("l_quantity > 10",), ()]
    assert rows(S.build_group(spark.table("lineitem"), list(batch))) == oracle(batch, sf)
    for wrong in ("SELECT a FROM t", "SELECT l_returnflag, median(l_tax) FROM lineitem GROUP BY l_returnflag", "SELECT l_returnflag, sum(l_tax) FROM lineitem GROUP BY l_linestatus"):
        with pytest.raises(ValueError):
            parse_batch(spark, [wrong])


def test_relational_helpers(spark):
    left = spark.createDataFrame([("a", 5), ("a", 1), ("b", 9)], "k string, t int")
    right = spark.createDataFrame([("a", 2, 20), ("a", 5, 50), ("b", 10, 99)], "k string, t int, v int")
    assert sorted((r["k"], r["t"], r["last_v"]) for r in as_of(left, right, "k", "t", "v").collect()) == [("a", 1, None), ("a", 5, 50), ("b", 9, None)]
    spans = spark.createDataFrame([(1, 0.0, 3.0), (2, 3.0, 30.0)], "j int, lo double, hi double")
    points = spark.createDataFrame([(3.0,), (12.5,), (31.0,)], "x double")
    assert sorted((r["x"], r["j"]) for r in interval_join(points, "x", spans, "lo", "hi", 4.0).collect()) == [(3.0, 1), (3.0, 2), (12.5, 2)]
    assert {r["k"]: r["n"] for r in salted_count(left, "k").collect()} == {"a": 2, "b": 1}
