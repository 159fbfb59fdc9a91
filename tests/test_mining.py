import random
import re
from collections import Counter
from itertools import combinations

import pytest
from pyspark.sql import functions as F

from votemine import api
from votemine.functions import itemsets as fx
from votemine.operators import exact, miners, quality, sampling, transactions, vote
from votemine.plans import params
from votemine.sources.baskets import baskets

TINY = [(1, ["a", "b", "c"]), (2, ["a", "b"]), (3, ["a", "b"]), (4, ["a", "d"]), (5, [])]


@pytest.fixture(scope="module")
def tiny(spark):
    return spark.createDataFrame(TINY, "tid bigint, items array<string>").cache()


@pytest.fixture(scope="module")
def noisy(spark):
    r = random.Random(3)
    rows = [(i, sorted({x for x in "abcdefg" if r.random() < 0.45} | ({"a", "b", "c"} if r.random() < 0.3 else set()))) for i in range(600)]
    return spark.createDataFrame(rows, "tid bigint, items array<string>").cache()


def as_dict(df):
    return {tuple(r["items"]): r["cnt"] for r in df.collect()}


def by_hand(rows, least):
    out = {}
    for _, items in rows:
        for n in range(1, len(items) + 1):
            for s in combinations(items, n):
                out[s] = out.get(s, 0) + 1
    return {k: v for k, v in out.items() if v >= least}


@pytest.mark.parametrize("algo", list(exact.ALGORITHMS))
def test_exact_algorithms_agree(tiny, noisy, algo):
    assert as_dict(exact.exact_itemsets(tiny, 0.4, algo)) == {("a",): 4, ("b",): 3, ("a", "b"): 3}
    rows = [(r["tid"], r["items"]) for r in noisy.collect()]
    assert as_dict(exact.exact_itemsets(noisy, 0.2, algo)) == by_hand(rows, 120)


@pytest.mark.parametrize("name", list(miners.MINERS))
def test_local_miners_agree_on_weighted_rows(name):
    r = random.Random(5)
    for _ in range(30):
        rows = {}
        for _ in range(40):
            rows[tuple(sorted(x for x in "abcdefgh" if r.random() < 0.4))] = r.randint(1, 5)
        flat = [(0, k) for k, m in rows.items() for _ in range(m)]
        assert miners.MINERS[name](rows, 12) == by_hand(flat, 12)


def test_miner_guard():
    with pytest.raises(miners.TooManyItemsets):
        miners.vertical({tuple("abcdefghij"): 5}, 1, most=100)


def test_kth_count_with_ties():
    rows = {("a", "b"): 5, ("c",): 5, ("d",): 1}
    assert miners.kth_count(rows, 3, miners.vertical) == 5
    assert miners.kth_count(rows, 5, miners.vertical) == 1
    assert miners.kth_count(rows, 50, miners.growth) == 1


def test_topk_keeps_ties(tiny):
    assert as_dict(exact.exact_topk(tiny, 2)) == {("a",): 4, ("b",): 3, ("a", "b"): 3}


def test_rules_by_hand(tiny):
    rules = exact.exact_rules(exact.growth_library(tiny, 0.4), 0.8)
    assert [(r["antecedent"], r["consequent"], r["freq"], r["conf"]) for r in rules.collect()] == [(["b"], ["a"], 0.6, 1.0)]
    seq = exact.rules_sequential(exact.growth_library(tiny, 0.2), 0.5)
    par = exact.exact_rules(exact.growth_library(tiny, 0.2), 0.5)
    key = lambda df: sorted((tuple(r["antecedent"]), tuple(r["consequent"]), r["conf"]) for r in df.collect())
    assert key(seq) == key(par)


def test_maximal_and_closed(tiny):
    found = exact.growth_library(tiny, 0.2)
    assert as_dict(exact.maximal_itemsets(found)) == {("a", "b", "c"): 1, ("a", "d"): 1}
    assert as_dict(exact.closed_itemsets(found)) == {("a",): 4, ("a", "b"): 3, ("a", "b", "c"): 1, ("a", "d"): 1}


def test_blow_up_guard(spark):
    wide = spark.createDataFrame([(1, [f"i{i:03d}" for i in range(60)])], "tid bigint, items array<string>")
    with pytest.raises(exact.BlowUp):
        exact.powerset_count(wide, 0.5)
    with pytest.raises(exact.BlowUp):
        exact.brute_force(wide, 0.5)


def test_d_index_and_profile(spark, tiny):
    assert transactions.profile(tiny) == transactions.Profile(5, 2, 3)
    assert transactions.d_index(tiny).first()["d"] == 2
    empty = tiny.limit(0)
    assert transactions.profile(empty) == transactions.Profile(0, 0, 0) and transactions.d_index(empty).first()["d"] == 0


def test_dirty_items(spark):
    rows = spark.createDataFrame([(1, "b"), (1, None), (1, "a"), (1, "b"), (2, None)], "tid bigint, item string")
    assert [(r["tid"], r["items"]) for r in baskets(rows, "tid", "item").collect()] == [(1, ["a", "b"])]
    one = spark.createDataFrame([(["b", None, "a", "b"],)], "items array<string>").select(fx.canon(F.col("items"))).first()[0]
    assert one == ["a", "b"]


def test_support_both_ways(noisy):
    wanted = noisy.sparkSession.createDataFrame([(["a", "b"],), (["a", "z"],), (["c"],)], "items array<string>")
    a = as_dict(transactions.support(noisy, wanted))
    b = as_dict(transactions.support(noisy, wanted, most_broadcast=1))
    assert a == b and a[("a", "z")] == 0 and a[("c",)] > 0


def test_encode_decode(noisy):
    coded, words = transactions.encode(noisy)
    found = exact.growth_library(noisy, 0.3)
    got = exact.growth_library(coded, 0.3)
    assert as_dict(transactions.decode(got, words)) == as_dict(found) == as_dict(transactions.decode(got, words, most=1))


def test_subsets_and_predicates(spark):
    row = spark.createDataFrame([(["a", "b", "c"], ["a", "c"], ["d"])], "x array<string>, y array<string>, z array<string>")
    got = row.select(fx.subsets(F.col("x"), 1, 2), fx.contains_itemset(F.col("x"), F.col("y")), fx.is_subset(F.col("y"), F.col("x")), fx.is_disjoint(F.col("x"), F.col("z")), fx.itemset_size_between(F.col("x"), 2, 3)).first()
    assert sorted(map(tuple, got[0])) == [("a",), ("a", "b"), ("a", "c"), ("b",), ("b", "c"), ("c",)]
    assert list(got)[1:] == [True, True, True, True]


@pytest.mark.parametrize("mode", ["onepass", "hashed", "partitioned"])
def test_samples_have_exact_sizes(noisy, mode):
    plan = params.plan_min_transfer(0.1, 0.1, 5)
    drawn = sampling.draw_samples(noisy, plan, 3, mode)
    got = {r["sample_id"]: r["n"] for r in drawn.groupBy("sample_id").agg(F.sum("mult").alias("n")).collect()}
    assert got == dict.fromkeys(range(plan.n_samples), plan.sample_rows)
    again = sampling.draw_samples(noisy, plan, 3, mode)
    key = lambda df: sorted((r["sample_id"], r["tid"], r["mult"]) for r in df.collect())
    assert key(drawn) == key(again)


def test_draws_are_uniform(spark):
    n = 50
    rows = sampling.hashed_draws(spark, 40, 5000, n, 1).groupBy("idx").agg(F.sum("mult").alias("m")).collect()
    expected = 40 * 5000 / n
    chi = sum((r["m"] - expected) ** 2 / expected for r in rows)
    assert len(rows) == n and chi < 95  # 49 degrees of freedom, 1 in 10000


def test_numbers_are_dense_in_order(spark):
    rows = spark.createDataFrame([(x,) for x in (5, None, 90, -3, 2**62, -(2**62), 7, 7)], "tid bigint")
    made, n = sampling.numbered(rows)
    got = sorted((r["idx"], r["tid"]) for r in made.collect())
    assert n == 8 and got == list(enumerate([None, -(2**62), -3, 5, 7, 7, 90, 2**62]))


ODD_IDS = {
    "null": lambda i: None if i % 2 else i,
    "repeated": lambda i: i % 10,
    "negative": lambda i: -i,
    "wide": lambda i: (i * 0x9E3779B97F4A7C15 + 2**63) % 2**64 - 2**63,
    "outlier": lambda i: i if i else 2**62,
    "one": lambda i: 1,
}


@pytest.mark.parametrize("kind", list(ODD_IDS))
def test_rows_are_drawn_whatever_their_ids(spark, kind):
    rows = [(ODD_IDS[kind](i), ["a", "b"] if i % 2 else ["a"]) for i in range(100)]
    tx = spark.createDataFrame(rows, "tid bigint, items array<string>").repartition(4)
    plan = params.plan_min_transfer(0.1, 0.1, 2)
    truth = exact.growth_library(tx, 0.2)
    for mode in ("onepass", "hashed", "partitioned"):
        drawn = sampling.draw_samples(tx, plan, 3, mode)
        got = {r["sample_id"]: r["n"] for r in drawn.groupBy("sample_id").agg(F.sum("mult").alias("n")).collect()}
        assert got == dict.fromkeys(range(plan.n_samples), plan.sample_rows)
        mined = api.mine_itemsets(tx, 0.3, 0.1, 0.1, mode=mode)
        assert all(r["violations"] == 0 for r in quality.check_itemsets(mined.result, truth, 0.3, 0.1).collect())


@pytest.mark.parametrize("mode", ["onepass", "partitioned"])
def test_split_local_draws_are_uniform_and_independent(spark, mode):
    n, plan = 60, params.plan_fixed_rows(5000, 0.1, 0.1, 2, 40)
    tx = spark.createDataFrame([(i, ["a"]) for i in range(n)], "tid bigint, items array<string>").repartitionByRange(5, "tid")
    rows = sampling.draw_samples(tx, plan, 9, mode).collect()
    count = {(r["sample_id"], r["tid"]): r["mult"] for r in rows}
    each = [sum(count.get((s, i), 0) for s in range(40)) for i in range(n)]
    assert sum((m - 40 * 5000 / n) ** 2 / (40 * 5000 / n) for m in each) < 105  # 59 degrees of freedom, 1 in 5000
    half = [sum(count.get((s, i), 0) for i in range(n // 2)) for s in range(40)]  # binomial over samples: as uneven as chance has it
    assert 20 < sum((h - 2500) ** 2 / 1250 for h in half) < 75


def test_too_few_draws_are_an_error(spark, noisy):
    with pytest.raises(Exception, match="ShortSample"):
        sampling.draw_samples(noisy, params.plan_min_transfer(0.1, 0.1, 5), 1, "onepass", universe=10_000)
    for mode in ("onepass", "hashed", "partitioned", "poisson"):
        assert sampling.draw_samples(noisy.limit(0), params.plan_min_transfer(0.1, 0.1, 5), 1, mode).count() == 0


def test_sampling_reads_the_input_once(spark, tmp_path):
    path = str(tmp_path / "tx")
    spark.createDataFrame([(i, ["a", "b"][: 1 + i % 2]) for i in range(1000)], "tid bigint, items array<string>").repartition(4).write.parquet(path)
    tx = spark.read.parquet(path)
    plan = params.plan_min_transfer(0.1, 0.1, 2)
    made = sampling.one_pass_draws(tx, plan, 1, 1000)
    assert "Exchange" not in made._jdf.queryExecution().executedPlan().toString() and not sampling.moves_rows(tx)
    assert sampling.partition_draws(tx, plan, 1)._jdf.queryExecution().executedPlan().toString().count("Scan parquet") == 1


def test_text_baskets_with_hashed_ids_are_mined(spark, tmp_path):
    from votemine.sources.files import read_basket_text

    (tmp_path / "b.txt").write_text("\n".join("milk bread" if i % 3 else "milk eggs" for i in range(300)))
    got = {tuple(r["items"]): r["freq_est"] for r in api.mine_itemsets(read_basket_text(spark, str(tmp_path / "b.txt")), 0.5, 0.1, 0.1).result.collect()}
    assert set(got) >= {("milk",), ("bread",), ("bread", "milk")} and abs(got[("milk",)] - 1) < 0.1


def test_odd_rows_are_counted_alike_by_both_ways(spark):
    rows = [(1, ["a", "b"]), (1, ["a", "b"]), (1, ["a"]), (None, ["b"]), (2, []), (3, None), (4, ["a", "a", "b"])]
    tx = spark.createDataFrame(rows, "tid bigint, items array<string>")
    wanted = spark.createDataFrame([(["a"],), (["a", "b"],), (["z"],), ([],)], "items array<string>")
    few, many = (as_dict(transactions.support(tx, wanted, most_broadcast=n)) for n in (100, 1))
    assert few == many == {("a",): 4, ("a", "b"): 3, ("z",): 0, (): 6}
    for most in (1, 1000):
        coded, words = transactions.encode(tx, most=most)
        back = transactions.decode(coded, words, most=most).collect()
        assert sorted((str(r["tid"]), str(r["items"])) for r in back) == sorted((str(t), str(sorted(set(x)) if x is not None else None)) for t, x in rows)


def test_recount_equals_brute_force_both_ways(noisy):
    plan = params.plan_min_transfer(0.1, 0.1, 5)
    samples = sampling.draw_samples(noisy, plan, 4)
    wanted = noisy.sparkSession.createDataFrame([(["a", "b"],), (["c"],), (["a", "z"],)], "items array<string>")
    held = [(r["sample_id"], set(r["items"]), r["mult"]) for r in samples.collect()]
    for most in (1, 100):
        got = {(r["grp"], tuple(r["items"])): r["cnt"] for r in transactions.containing(samples.select(F.col("sample_id").alias("grp"), "items", "mult"), wanted, most).collect()}
        want = Counter()
        for s, items, m in held:
            for w in (("a", "b"), ("c",)):
                if set(w) <= items:
                    want[(s, w)] += m
        assert got == dict(want)


def test_one_partition_a_sample(noisy):
    plan = params.plan_min_transfer(0.1, 0.1, 5)
    placed = sampling.place(sampling.draw_samples(noisy, plan, 1), plan.n_samples)
    per = placed.groupBy(F.spark_partition_id()).agg(F.count_distinct("sample_id").alias("n")).collect()
    assert len(per) == plan.n_samples and {r["n"] for r in per} == {1}


def test_shortest_interval_and_ties(spark):
    df = spark.createDataFrame([([0.1, 0.2, 0.21, 0.3, 0.31],), ([0.1, 0.2, 0.3],), ([0.1],)], "v array<double>")
    got = [r[0] for r in df.select(fx.shortest_interval(F.col("v"), 2)).collect()]
    assert (got[0]["a"], got[0]["b"]) == (0.2, 0.21) and (got[1]["a"], got[1]["b"]) == (0.1, 0.2) and got[2] is None
    twin = df.select(F.explode("v").alias("x"), F.monotonically_increasing_id().alias("id"))
    assert twin.groupBy().agg(fx.shortest_vote_interval(F.col("x"), F.lit(2)).alias("i")).first()["i"] is not None


@pytest.mark.parametrize("miner", ["vertical", "growth", "levelwise", "dataframe"])
def test_vote_miner_keeps_its_promise(noisy, miner):
    mined = api.mine_itemsets(noisy, 0.3, 0.1, 0.1, miner=miner)
    truth = exact.growth_library(noisy, 0.2)
    assert all(r["violations"] == 0 for r in quality.check_itemsets(mined.result, truth, 0.3, 0.1).collect())
    rows = mined.result.collect()
    assert rows and all(mined.plan.min_votes <= r["votes"] <= mined.plan.n_samples and r["lo"] <= r["freq_est"] <= r["hi"] for r in rows)


def test_recount_clip_single_partitioned(noisy):
    truth = exact.growth_library(noisy, 0.2)
    for mined in (
        api.mine_itemsets(noisy, 0.3, 0.1, 0.1, recount=True), api.mine_itemsets(noisy, 0.3, 0.1, 0.1, clip=True),
        api.mine_single(noisy, 0.3, 0.1, 0.1), api.mine_itemsets(noisy, 0.3, 0.1, 0.1, mode="partitioned"),
    ):
        assert all(r["violations"] == 0 for r in quality.check_itemsets(mined.result, truth, 0.3, 0.1).collect())


def test_lines_are_mined_without_building_transactions(spark, noisy):
    lines = noisy.select("tid", F.explode("items").alias("item"))
    truth = exact.growth_library(noisy, 0.2)
    for options in ({"ids": noisy.select("tid")}, {"ids": noisy.select("tid"), "d_upper": 7, "mode": "hashed"}):
        mined = api.mine_lines(lines, "tid", "item", 0.3, 0.1, 0.1, **options)
        assert all(r["violations"] == 0 for r in quality.check_itemsets(mined.result, truth, 0.3, 0.1).collect())
    assert api.mine_lines(lines, "tid", "item", 0.3, 0.1, 0.1).plan.d == transactions.profile(noisy).d


def test_topk_and_rules_keep_their_promise(noisy):
    top = api.mine_topk(noisy, 5, 0.1, 0.1).result
    assert all(r["violations"] == 0 for r in quality.check_topk(top, exact.growth_library(noisy, 0.1), 5, 0.1).collect())
    rules = api.mine_rules(noisy, 0.3, 0.5, 0.15, 0.1).result
    truth = exact.exact_rules(exact.growth_library(noisy, 0.1), 0.3)
    assert all(r["violations"] == 0 for r in quality.check_rules(rules, truth, 0.3, 0.5, 0.15).collect())
    assert api.best_k(api.mine_topk(noisy, 5, 0.1, 0.1), 3).count() >= 3


def test_edges(spark, tiny):
    with pytest.raises(ValueError):
        api.mine_itemsets(tiny, 0.02, 0.05, 0.01)
    with pytest.raises(ValueError):
        exact.exact_itemsets(tiny, 0.0)
    nothing = spark.createDataFrame([(i, [f"x{i}"]) for i in range(200)], "tid bigint, items array<string>")
    out = api.mine_itemsets(nothing, 0.5, 0.1, 0.1).result
    assert out.count() == 0 and out.columns == ["items", "freq_est", "lo", "hi", "votes"]
    same = spark.createDataFrame([(i, ["a", "b", "c"]) for i in range(30)], "tid bigint, items array<string>")
    assert {tuple(r["items"]): r["freq_est"] for r in api.mine_itemsets(same, 1.0, 0.1, 0.1).result.collect()} == dict.fromkeys(by_hand([(0, list("abc"))], 1), 1.0)


def test_false_positive_counts(noisy):
    rows = noisy.count()
    truth = exact.growth_library(noisy, 0.2)
    perfect = truth.where("freq >= 0.3").select("items", F.col("freq").alias("freq_est"), (F.col("freq") - 0.05).alias("lo"), (F.col("freq") + 0.05).alias("hi"), F.lit(9).alias("votes"))
    got = quality.false_positives(perfect, truth, 0.3, 0.1, rows).first()
    assert (got["missed"], got["afp"], got["forbidden"]) == (0, 0, 0) and got["max_afp"] == truth.where("freq < 0.3").count()
    missing = quality.check_itemsets(perfect.limit(1), truth, 0.3, 0.1).where("property = '1_missed'").first()["violations"]
    assert missing == got["real_fi"] - 1


def test_vote_main_path_plan(noisy):
    plan = params.plan_min_transfer(0.1, 0.1, 5)
    samples = sampling.draw_samples(noisy, plan, 1, universe=600)
    text = vote.estimate(vote.vote(miners.mine_samples(samples, plan, 0.2), plan), plan)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in text and "BatchEvalPython" not in text


def test_word_queries_count_whole_texts(spark, tmp_path):
    from votemine import queries

    head = " ".join(f"head{chr(97 + i)}" for i in range(14))
    texts = {1: f"{head} Tail other", 2: f"other {head}. TAIL", 3: "tail", 4: None, 5: "12 !"}
    spark.createDataFrame(list(texts.items()), "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, 2, 0), (3, 1, 1)], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    words = {i: set(re.findall("[a-z]+", t.lower())) for i, t in texts.items() if t and re.findall("[a-z]+", t.lower())}
    labelled = {1: words[1] | {"quality=2", "toxic=0"}, 3: words[3] | {"quality=1", "toxic=1"}}
    for name, tx in (("words_exact_len2", words), ("label_items_exact_len2", labelled)):
        want = Counter(c for items in tx.values() for n in (1, 2) for c in combinations(sorted(items), n))
        assert {tuple(r["itemset"].split("|")): r["cnt"] for r in queries.QUERIES[name](spark, str(tmp_path)).collect()} == want
    assert {r["tid"]: set(r["itemset"].split("|")) for r in queries.QUERIES["label_items"](spark, str(tmp_path)).collect()} == labelled
    for name, tx in (("profile_doc_head_words", words), ("profile_label_items", labelled)):
        row = queries.QUERIES[name](spark, str(tmp_path)).first()
        assert row["n"] == len(tx) and row["max_len"] == max(map(len, tx.values()))


def test_exact_queries_return_itemsets_of_any_size(spark, tmp_path):
    from votemine import queries

    r = random.Random(8)
    parts = [(i, f"Brand#{i % 3}", f"TYPE {i % 2}") for i in range(6)]
    lines = [(o, r.randrange(6), r.choice("AN"), r.choice("FO")) for o in range(40) for _ in range(2)]
    spark.createDataFrame(parts, "p_partkey bigint, p_brand string, p_type string").write.parquet(str(tmp_path / "part.parquet"))
    spark.createDataFrame(lines, "l_orderkey bigint, l_partkey bigint, l_returnflag string, l_linestatus string").write.parquet(str(tmp_path / "lineitem.parquet"))
    tx = {}
    for order, part, flag, status in lines:
        tx.setdefault(order, set()).update({f"b:{parts[part][1]}", f"t:{parts[part][2]}", f"r:{flag}", f"s:{status}"})
    count = Counter(c for items in tx.values() for n in range(1, len(items) + 1) for c in combinations(sorted(items), n))
    for name, theta, keep in (("exact_mixed", 0.09, None), ("growth_library_mixed", 0.12, None), ("growth_sharded_mixed", 0.12, None), ("exact_brands", 0.02, "b:")):
        if keep:
            brands = [sorted(x[2:] for x in items if x.startswith(keep)) for items in tx.values()]
            count = Counter(c for items in brands for n in range(1, len(items) + 1) for c in combinations(items, n))
        want = {c: n for c, n in count.items() if n >= params.at_least(theta, len(tx))}
        assert {tuple(x["itemset"].split("|")): x["cnt"] for x in queries.QUERIES[name](spark, str(tmp_path)).collect()} == want
        assert keep or max(map(len, want)) > 3
