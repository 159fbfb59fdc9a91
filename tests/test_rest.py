import datetime as dt
from collections import Counter

import pytest
from pyspark.sql import functions as F

from votemine import workloads
from votemine.functions import itemsets as fx
from votemine.operators import costs, exact
from votemine.sources import files
from votemine.sources.baskets import VIEWS, basket
from votemine.sources.synth import LONG, SHORT, patterns, synth_baskets
from votemine.streaming import baskets as streams

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("view", list(VIEWS))
def test_views_are_canonical(spark, view):
    tx = basket(spark, SF, view)
    assert tx.count() > 0 and tx.select("tid").distinct().count() == tx.count()
    assert tx.where(F.col("items") != fx.canon(F.col("items"))).count() == 0


def test_files_round_trip(spark, tmp_path):
    (tmp_path / "in.txt").write_text("b a b\n\nc a\n")
    tx = files.read_basket_text(spark, str(tmp_path / "in.txt"))
    assert sorted(tuple(r["items"]) for r in tx.collect()) == [("a", "b"), ("a", "c")]
    (tmp_path / "long.csv").write_text("tid,item\n1,a\n1,b\n1,a\n2,c\n")
    assert sorted(tuple(r["items"]) for r in files.read_long(spark, str(tmp_path / "long.csv")).collect()) == [("a", "b"), ("c",)]
    found = exact.growth_library(tx, 0.5)
    for fmt in ("parquet", "json", "csv", "noop"):
        files.write_result(found, str(tmp_path / fmt), fmt, partition_by_size=fmt == "parquet")
    assert spark.read.parquet(str(tmp_path / "parquet")).count() == found.count()
    assert "orders" in files.register_views(spark, SF) and spark.sql("SELECT count(*) FROM order_types").first()[0] > 0


def test_synthetic_baskets(spark):
    tx = synth_baskets(spark, 2000, **SHORT)
    assert tx.count() == 2000 and tx.exceptAll(synth_baskets(spark, 2000, **SHORT)).count() == 0
    mean = tx.agg(F.avg(F.size("items"))).first()[0]
    assert 3 < mean < 8
    sets, weight, _ = patterns(LONG["n_items"], LONG["avg_pattern"], LONG["n_patterns"], 0.1, 0.1, 1)
    assert len(sets) == 20 and abs(weight.sum() - 1) < 1e-9


def test_costs(spark):
    tx = basket(spark, SF, "order_types").cache()
    rows = costs.segments(tx, 0.12)
    assert [r["segment"] for r in rows] == costs.SEGMENTS
    assert 0 <= costs.scan_share(rows) <= 1 and costs.relative_gain(5.0, 10.0) == 0.5
    assert [m for m, _ in costs.compare_runtimes(tx, 0.12)] == list(costs.METHODS)
    assert workloads.speedup({2: 10.0, 4: 5.0}) == {2: 1.0, 4: 2.0}
    assert exact.replication(tx, 0.1, 3).first()["sent"] <= 3 * tx.count()


def test_repeated_keeps_frequencies(spark):
    tx = basket(spark, SF, "order_types")
    a = {tuple(r["items"]): round(r["freq"], 9) for r in exact.growth_library(tx, 0.1).collect()}
    b = {tuple(r["items"]): round(r["freq"], 9) for r in exact.growth_library(workloads.repeated(tx, 3), 0.1).collect()}
    assert a == b


def test_table_functions(spark):
    fx.register(spark)
    assert spark.sql("SELECT explode(x) FROM (SELECT subsets_of(array('b', 'a'), 2) AS x)").count() == 3 == fx.with_subsets(spark.sql("SELECT array('b', 'a') AS items"), 2).count()
    assert spark.sql("SELECT explode(x) FROM (SELECT rules_of(array('c', 'a', 'b')) AS x)").count() == 6 == fx.with_rules(spark.sql("SELECT array('c', 'a', 'b') AS items")).count()


def _events(spark, tmp_path, batches):
    schema = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
    start = dt.datetime(2024, 1, 1)
    for i, rows in enumerate(batches):
        made = [(e, start + dt.timedelta(hours=h), u, t, 0.0, "{}") for e, h, u, t in rows]
        spark.createDataFrame(made, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / f"b{i}"))
    return streams.read_events(spark, f"{tmp_path}/b*", schema, files_per_trigger=1)


def test_stream_windows_and_late_rows(spark, tmp_path):
    stream = _events(spark, tmp_path, [[(1, 1, 7, "click"), (2, 2, 7, "view")], [(3, 100, 7, "click"), (3, 100, 7, "click")], [(7, 101, 9, "view")], [(4, 1, 8, "view"), (5, 101, 7, "view")], [(6, 200, 7, "error")]])
    done = streams.run_available(streams.tumbling_baskets(stream, "1 day", "1 hour"))
    got = {(r["user_id"], str(r["start"])[:10]): r["items"] for r in done.collect()}
    assert got[(7, "2024-01-01")] == ["click", "view"] and got[(7, "2024-01-05")] == ["click", "view"]
    assert (8, "2024-01-01") not in got  # behind the watermark
    assert streams.run_available(streams.distinct_events(stream)).count() >= 4


def test_stream_sessions_static_join_and_mining(spark, tmp_path):
    stream = _events(spark, tmp_path, [[(1, 0, 7, "click"), (2, 0.2, 7, "view"), (3, 5, 7, "click")], [(4, 400, 1, "view")]])
    sessions = streams.run_available(streams.session_baskets(stream, "30 minutes", "1 hour")).collect()
    assert sorted((r["items"], r["events"]) for r in sessions if r["user_id"] == 7) == [(["click"], 1), (["click", "view"], 2)]
    tags = spark.createDataFrame([("click", "act")], "event_type string, tag string")
    assert streams.run_available(streams.with_tags(stream, tags)).where("tag = 'act'").count() == 2
    assert streams.run_available(streams.sliding_baskets(stream, late="1 hour")).count() > 0
    kept = []
    streams.mine_batches(stream, lambda tx: exact.growth_library(tx, 0.5), lambda df, n: kept.append(df.count()))
    assert kept and kept[-1] > 0


def test_stream_sessions_equal_the_batch(spark):
    from votemine import queries

    key = lambda r: (r["user_id"], str(r["start"]), r["events"], r["itemset"])
    got, want = (sorted(map(key, queries.QUERIES[n](spark, SF).collect())) for n in ("stream_sessions", "session_baskets"))
    assert len(want) > 0 and got == want


def test_reservoirs_are_full_and_uniform(spark, tmp_path):
    """Three batches of events, dealt over shards and merged: every event as likely as any other."""
    stream = _events(spark, tmp_path, [[(100 * b + i, b * 24 + i / 10, 1, f"t{100 * b + i}") for i in range(100)] for b in range(3)])
    shards = streams.run_available(streams.reservoirs(stream, 4, 1500, shards=5), "update")
    rows = streams.merged_reservoirs(shards, 1500).collect()
    assert {r["sample_id"] for r in rows} == {0, 1, 2, 3} and all(len(r["slots"]) == 1500 and "" not in r["slots"] and r["seen"] == 300 for r in rows)
    count = Counter(x for r in rows for x in r["slots"])
    assert len(count) == 300 and sum((c - 20) ** 2 / 20 for c in count.values()) < 400  # 299 degrees of freedom, 1 in 10000


def test_balanced_groups_and_candidates(spark):
    tx = spark.createDataFrame([(i, [f"x{j}" for j in range(6) if (i >> j) & 1 or j < 2]) for i in range(256)], "tid bigint, items array<string>")
    ranked, rows, least = exact.item_groups(tx, 0.2, 3)
    assert rows == 256 and {r["grp"] for r in ranked.collect()} == {0, 1, 2}
    want = {tuple(r["items"]): r["cnt"] for r in exact.growth_library(tx, 0.2).collect()}
    for groups in (1, 3, 50):
        for miner in ("vertical", "growth"):
            assert {tuple(r["items"]): r["cnt"] for r in exact.growth_sharded(tx, 0.2, groups, miner).collect()} == want
    level = spark.createDataFrame([(["a", "b"],), (["a", "c"],), (["b", "c"],), (["a", "d"],)], "items array<string>")
    assert [r["items"] for r in exact.next_candidates(level, 3).collect()] == [["a", "b", "c"]]


def test_stage_metrics_are_those_of_the_run(spark):
    log = costs.StageLog(spark)
    spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect()
    stages = log.since()
    assert len(stages) >= 2 and any(s["written_mb"] > 0 for s in stages) and any(s["read_mb"] > 0 for s in stages) and log.since() == []


def test_entry_point():
    import __spark_entry__ as e

    found, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(found) and len(found) > 80


def test_patterns_by_size_reads_equal_transactions_once(spark, monkeypatch):
    """The rows of a table four times over are counted, but its mining sees no more of them than of one."""
    tx, seen, whole = basket(spark, SF, "order_types"), [], exact.containing
    monkeypatch.setattr(exact, "containing", lambda rows, wanted: seen.append((rows.count(), rows.agg(F.sum("mult")).first()[0])) or whole(rows, wanted))
    n, kinds = tx.count(), tx.select("items").distinct().count()
    want = exact.growth_library(tx, 0.12).agg(F.count("*"), F.max(F.size("items"))).first()
    rows = costs.patterns_by_size(spark, {n: tx, 4 * n: workloads.repeated(tx, 4)}, 0.12).collect()
    assert [tuple(r) for r in rows] == [(n, *want), (4 * n, *want)] and set(seen) == {(kinds, n), (kinds, 4 * n)} and kinds < n
    odd = spark.createDataFrame([(None, ["a", "b"]), (1, ["a", "b"]), (1, None), (2, []), (3, ["a", "a"])], "tid bigint, items array<string>")
    assert {tuple(r["items"]): r["cnt"] for r in exact.levelwise_exact(odd, 0.4, merged=True).collect()} == {("a",): 3, ("b",): 2, ("a", "b"): 2}
    assert exact.levelwise_exact(odd.limit(0), 0.4, merged=True).count() == 0


def test_draws_check_draws_from_the_orders(spark, tmp_path):
    from votemine import queries

    spark.createDataFrame([(1, 1), (2, 1), (2, 2), (7, 2)], "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(1, "A"), (2, "B")], "p_partkey long, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    rows = queries.QUERIES["draws_check"](spark, str(tmp_path)).collect()
    assert len(rows) == queries._TYPES.n_samples and {(r["distinct_rows"], r["sample_rows"]) for r in rows} == {(3, queries._TYPES.sample_rows)}


#: Queries whose settings meet what is measured on the orders.
MEASURED = ["vote_failure_grid", "topk_size_grid", "sample_size_grid", "rule_size_grid", "plan_inverse_grid", "plan_grid", "plan_formulas_as_sql"]


@pytest.fixture(scope="module")
def few_orders(spark, tmp_path_factory):
    """Two orders of three brands and one of one brand are urgent (d 2), one order of four brands is low (d 1), one has no lines, one no priority (d 1)."""
    path = tmp_path_factory.mktemp("orders")
    lines = [(o, p) for o, parts in {1: (1, 2, 3), 2: (1, 2, 4), 3: (1, 1), 4: (1, 2, 3, 4), 6: (2,)}.items() for p in parts]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{path}/lineitem.parquet")
    spark.createDataFrame([(i, f"B{i}") for i in range(1, 5)], "p_partkey long, p_brand string").write.parquet(f"{path}/part.parquet")
    orders = [(1, "URGENT"), (2, "URGENT"), (3, "URGENT"), (4, "LOW"), (5, "LOW"), (6, None)]
    spark.createDataFrame(orders, "o_orderkey long, o_orderpriority string").write.parquet(f"{path}/orders.parquet")
    return str(path)


def test_settings_meet_measured_d(spark, few_orders):
    from votemine import queries

    for name in MEASURED:
        df = queries.QUERIES[name](spark, few_orders)
        assert {f.split("/")[-2] for f in df.inputFiles()} >= {"lineitem.parquet", "orders.parquet"}, name
        assert {(r["priority"], r["d"]) for r in df.collect()} == {("URGENT", 2), ("LOW", 1), (None, 1)}, name


def test_inverse_plans_beyond_the_limits_are_null(spark):
    from votemine import queries

    assert queries._inverse(46, 9000, 0.05, 0.01, 5)[2:] == (41, 6580)
    assert queries._inverse(46, 9000, 0.05, 0.01, 25)[1:3] == (None, None)
