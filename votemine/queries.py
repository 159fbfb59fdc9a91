"""Registered queries of the mining engine and their SQL twins.

Itemsets are shown as sorted items joined by `|`, counts as longs, doubles rounded to six places. Randomised queries use
hashed draws and plans from a fixed d, so DuckDB makes the same samples.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from votemine import api, oracle, workloads
from votemine.functions import itemsets as fx
from votemine.operators import costs, exact, miners, quality, sampling, transactions, vote
from votemine.plans import params
from votemine.schemas import EVENTS
from votemine.session import stored, table
from votemine.sources.baskets import basket, mixed_lines
from votemine.streaming import baskets as streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f: Callable[[SparkSession, str], DataFrame]):
        QUERIES[name] = f
        if sql is not None:
            ORACLE_SQL[name] = sql
        return f

    return keep


def r6(c: Column | str) -> Column:
    return F.round(c, 6)


def shown(found: DataFrame) -> DataFrame:
    """Exact itemsets."""
    return found.select(fx.itemset_key(F.col("items")).alias("itemset"), F.col("cnt").cast("long").alias("cnt"), r6("freq").alias("freq"))


def shown_votes(voted: DataFrame) -> DataFrame:
    return voted.select(fx.itemset_key(F.col("items")).alias("itemset"), *[r6(c).alias(c) for c in ("freq_est", "lo", "hi")], "votes")


def shown_rules(rules: DataFrame) -> DataFrame:
    rest = [c for c in rules.columns if c not in ("antecedent", "consequent")]
    return rules.select(fx.itemset_key(F.col("antecedent")).alias("antecedent"), fx.itemset_key(F.col("consequent")).alias("consequent"), *[F.col(c) if c == "votes" else r6(c).alias(c) for c in rest])


# ---------------------------------------------------------------- profiles


def _profile(view: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        h = transactions.size_histogram(basket(spark, sf_dir, view)).withColumn("cum", F.sum("n").over(Window.orderBy(F.desc("len"))))
        return h.agg(F.sum("n").alias("n"), r6(F.sum(F.col("n") * F.col("len")) / F.sum("n")).alias("avg_len"), F.max("len").alias("max_len"), F.max(F.least(F.col("len").cast("long"), "cum")).alias("d"))

    return run


def _profile_sql(view: str) -> str:
    return f"""WITH {oracle.tx(view)}, h AS (SELECT len(items) AS len, count(*) AS n FROM tx GROUP BY 1), c AS (SELECT len, n, sum(n) OVER (ORDER BY len DESC) AS cum FROM h)
SELECT sum(n)::BIGINT AS n, round(sum(n * len) / sum(n), 6) AS avg_len, max(len)::INT AS max_len, max(least(len, cum))::BIGINT AS d FROM c"""


#: Views of whole texts: their SQL stops at twelve words and is no twin; tests hold them against brute force.
_WHOLE_TEXTS = {"doc_head_words", "label_items"}

for _view in oracle.VIEW_SQL:
    query(f"profile_{_view}", None if _view in _WHOLE_TEXTS else _profile_sql(_view))(_profile(_view))


@query("size_histogram", f"WITH {oracle.tx('order_mixed')} SELECT len(items)::INT AS len, count(*) AS n FROM tx GROUP BY 1")
def size_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return transactions.size_histogram(basket(spark, sf_dir, "order_mixed"))


@query("d_index_brands", f"SELECT d FROM ({_profile_sql('order_brands')})")
def d_index_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return transactions.d_index(basket(spark, sf_dir, "order_brands"))


@query(
    "support_pairs_brands",
    f"""WITH {oracle.tx('order_brands')}, occ AS (SELECT tid, unnest(items) AS item FROM tx)
SELECT x.item || '|' || y.item AS itemset, count(*) AS cnt, round(count(*) / (SELECT count(*) FROM tx), 6) AS freq FROM occ x JOIN occ y ON x.tid = y.tid AND x.item < y.item GROUP BY 1""",
)
def support_pairs_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    tx = basket(spark, sf_dir, "order_brands")
    brands = table(spark, sf_dir, "part").select("p_brand").distinct()
    pairs = brands.join(brands.select(F.col("p_brand").alias("other")), F.col("p_brand") < F.col("other")).select(F.array("p_brand", "other").alias("items"))
    return shown(transactions.support(tx, pairs)).where("cnt > 0")


@query("encode_decode_brands", f"WITH {oracle.tx('order_brands')} SELECT tid, list_aggregate(items, 'string_agg', '|') AS itemset FROM tx")
def encode_decode_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, words = transactions.encode(basket(spark, sf_dir, "order_brands"))
    return transactions.decode(coded, words).select("tid", fx.itemset_key(F.col("items")).alias("itemset"))


# ---------------------------------------------------------------- exact methods and baselines


def _exact(name: str, view: str, theta: float, algo: str, levels: int | None, wide: bool = False, **options) -> None:
    """All itemsets. The SQL twin counts any subset of a small alphabet, goes on size by size over a wide one, or unrolls `levels`."""
    sql = None if view in _WHOLE_TEXTS else oracle.wide_exact(view, theta) if wide else oracle.exact(view, theta) if levels is None else oracle.exact_levels(view, theta, levels)

    @query(name, sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return shown(exact.exact_itemsets(basket(spark, sf_dir, view), theta, algo, **options))


_exact("exact_types", "order_types", 0.1, "brute", None)
_exact("exact_brands", "order_brands", 0.02, "levelwise", None, wide=True)
_exact("exact_lineattrs", "line_attrs", 0.1, "levelwise", None, wide=True)
_exact("exact_userday", "user_day_events", 0.05, "library", None)
_exact("exact_userday_kinds", "user_day_kinds", 0.02, "levelwise", None, wide=True)
_exact("exact_embedding_peaks", "embedding_peaks", 0.06, "levelwise", 2)
_exact("exact_mixed", "order_mixed", 0.09, "library", None, wide=True)
_exact("exact_parts_empty", "order_parts", 0.06, "levelwise", 2)
_exact("exact_names", "order_names", 0.06, "levelwise", 2)
# items and pairs, as larger sets of whole texts' words are too many to write down: one set of 29 words has 2^29
_exact("words_exact_len2", "doc_head_words", 0.09, "levelwise", 2, max_len=2)
_exact("context_exact", "order_context", 0.02, "library", None, wide=True)
_exact("label_items_exact_len2", "label_items", 0.09, "levelwise", 2, max_len=2)
_exact("powerset_types", "order_types", 0.1, "powerset", None)
_exact("powerset_uncombined_types", "order_types", 0.1, "powerset", None, combine=False)
_exact("powerset_userday", "user_day_events", 0.05, "powerset", None)
_exact("growth_library_types", "order_types", 0.1, "library", None)
_exact("growth_library_mixed", "order_mixed", 0.12, "library", None, wide=True)
_exact("growth_sharded_types", "order_types", 0.1, "sharded", None)
_exact("growth_sharded_mixed", "order_mixed", 0.12, "sharded", None, wide=True)
_exact("levelwise_types", "order_types", 0.1, "levelwise", None)

_VIEWS_BY_COST = ["order_types", "order_brands", "order_mixed", "order_parts", "order_names", "line_attrs", "customer_brands", "user_day_events"]


@query(
    "powerset_cost_by_view",
    " UNION ALL ".join(f"SELECT '{v}' AS view, count(*) AS n, sum((1::BIGINT << len(items)) - 1)::BIGINT AS pairs, max(len(items))::INT AS max_len FROM ({oracle.VIEW_SQL[v]})" for v in _VIEWS_BY_COST),
)
def powerset_cost_by_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.union(exact.subset_pairs(basket(spark, sf_dir, v)).select(F.lit(v).alias("view"), "n", "pairs", "max_len") for v in _VIEWS_BY_COST)


_REPLICATION_SQL = f"""WITH {oracle.tx('order_types')}, occ AS (SELECT tid, unnest(items) AS item FROM tx),
hit AS (SELECT item, count(*) AS cnt FROM occ GROUP BY 1 HAVING count(*) >= {oracle.least(0.1)}),
ranked AS (SELECT item, (row_number() OVER (ORDER BY cnt DESC, item) - 1) % 3 AS grp FROM hit)
SELECT 3 AS groups, (SELECT count(*) FROM tx) AS n, count(*) AS sent FROM (SELECT DISTINCT tid, grp FROM occ JOIN ranked USING (item))"""


@query("growth_replication", _REPLICATION_SQL)
def growth_replication(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items dealt in turn, as SQL can."""
    return exact.replication(basket(spark, sf_dir, "order_types"), 0.1, 3, balanced=False)


@query(
    "topk_types_k10",
    f"{oracle.masks('order_types')} SELECT itemset, cnt, round(cnt / n, 6) AS freq FROM (SELECT *, rank() OVER (ORDER BY cnt DESC) AS r FROM fi) JOIN name USING (w), size WHERE r <= 10",
)
def topk_types_k10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(exact.exact_topk(basket(spark, sf_dir, "order_types"), 10))


def _rules(name: str, view: str, theta: float, gamma: float) -> None:
    @query(name, oracle.exact_rules(view, theta, gamma))
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return shown_rules(exact.exact_rules(exact.growth_library(basket(spark, sf_dir, view), theta), gamma))


_rules("rules_types", "order_types", 0.1, 0.5)
_rules("rules_userday", "user_day_events", 0.05, 0.4)


@query("rules_sequential_types", oracle.exact_rules("order_types", 0.1, 0.5))
def rules_sequential_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_rules(exact.rules_sequential(exact.growth_library(basket(spark, sf_dir, "order_types"), 0.1), 0.5))


@query(
    "rule_metrics_types",
    f"""{oracle.masks('order_types')}, hit AS (SELECT w, cnt FROM fi WHERE cnt >= {oracle.least(0.1)}),
r AS (SELECT a.w AS aw, z.w - a.w AS bw, z.cnt / n AS freq, a.cnt / n AS af, z.cnt / a.cnt::DOUBLE AS conf FROM hit z JOIN hit a ON (z.w & a.w) = a.w AND a.w < z.w, size WHERE z.cnt / a.cnt::DOUBLE >= 0.5::DOUBLE - 1e-12)
SELECT x.itemset AS antecedent, y.itemset AS consequent, round(freq, 6) AS freq, round(conf, 6) AS conf, round(conf / (b.cnt / n), 6) AS lift, round(freq - af * (b.cnt / n), 6) AS leverage,
  round(CASE WHEN conf < 1 THEN (1 - b.cnt / n) / (1 - conf) END, 6) AS conviction
FROM r JOIN fi b ON b.w = bw JOIN name x ON x.w = aw JOIN name y ON y.w = bw, size""",
)
def rule_metrics_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact.growth_library(basket(spark, sf_dir, "order_types"), 0.1)
    return shown_rules(exact.rule_metrics(exact.exact_rules(found, 0.5), found))


def _reduced(kind: str, test: str) -> str:
    return f"""{oracle.masks('order_types')}, hit AS (SELECT w, cnt FROM fi WHERE cnt >= {oracle.least(0.15)})
SELECT itemset, cnt, round(cnt / n, 6) AS freq FROM hit JOIN name USING (w), size WHERE NOT EXISTS (SELECT 1 FROM hit up WHERE (up.w & hit.w) = hit.w AND up.w <> hit.w {test})"""


@query("maximal_types", _reduced("maximal", ""))
def maximal_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(exact.maximal_itemsets(exact.growth_library(basket(spark, sf_dir, "order_types"), 0.15)))


@query("closed_types", _reduced("closed", "AND up.cnt = hit.cnt"))
def closed_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown(exact.closed_itemsets(exact.growth_library(basket(spark, sf_dir, "order_types"), 0.15)))


@query("with_item_types", f"SELECT * FROM ({oracle.exact('order_types', 0.1)}) WHERE list_contains(string_split(itemset, '|'), (SELECT min(p_type) FROM part))")
def with_item_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    first = table(spark, sf_dir, "part").agg(F.min("p_type")).first()[0]
    return shown(fx.with_item(exact.growth_library(basket(spark, sf_dir, "order_types"), 0.1), first))


# ---------------------------------------------------------------- plans


#: Settings are joined to what is measured on the tables: the d-index of the brands of the orders of each priority.
_MEASURED_SQL = f"""{oracle.tx('order_brands')}, sizes AS (SELECT o_orderpriority AS priority, len(items) AS len, count(*) AS n FROM tx JOIN orders ON tid = o_orderkey GROUP BY 1, 2),
cumulated AS (SELECT priority, len, sum(n) OVER (PARTITION BY priority ORDER BY len DESC) AS cum FROM sizes), measured AS (SELECT priority, max(least(len, cum))::INT AS d FROM cumulated GROUP BY 1)"""


def _measured(spark: SparkSession, sf_dir: str, settings: list[tuple], schema: str) -> DataFrame:
    """priority, d and the columns of `schema`: every setting for the orders of every priority."""
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tid"), F.col("o_orderpriority").alias("priority"))
    found = transactions.d_by(basket(spark, sf_dir, "order_brands").join(orders, "tid"), "priority")
    return found.crossJoin(F.broadcast(spark.createDataFrame(settings, schema)))  # a few settings


_PLANS = [(e, dl) for e in (0.05, 0.1) for dl in (0.01, 0.1)]


def _values(rows: list[tuple]) -> str:
    return ", ".join("(" + ", ".join(f"{x}::DOUBLE" if isinstance(x, float) else str(x) for x in r) + ")" for r in rows)


#: For each N the largest phi that leaves N/2 + 1 sure votes, found by halving: the vote condition itself is tested, no formula for phi.
_PLAN_SQL = f"""WITH RECURSIVE {_MEASURED_SQL}, settings(eps, delta) AS (VALUES {_values(_PLANS)}), grid AS (SELECT priority, eps, delta, d FROM measured, settings),
start AS (SELECT *, 0::DOUBLE AS lo, 1::DOUBLE AS hi, 0 AS step FROM grid, range(1, 65) t(n)),
halved AS (SELECT * FROM start UNION ALL SELECT priority, eps, delta, d, n,
  CASE WHEN n * (1 - (lo + hi) / 2) - sqrt(n * (1 - (lo + hi) / 2) * 2 * ln(1 / delta)) >= n / 2.0::DOUBLE + 1 THEN (lo + hi) / 2 ELSE lo END,
  CASE WHEN n * (1 - (lo + hi) / 2) - sqrt(n * (1 - (lo + hi) / 2) * 2 * ln(1 / delta)) >= n / 2.0::DOUBLE + 1 THEN hi ELSE (lo + hi) / 2 END, step + 1 FROM halved WHERE step < 60),
scan AS (SELECT priority, eps, delta, d, n, lo AS phi FROM halved WHERE step = 60 AND lo > 1e-12),
sized AS (SELECT *, ceil(2 / (eps * eps) * (d + ln(1 / phi)) - 1e-9)::BIGINT AS w, n * (1 - phi) - sqrt(n * (1 - phi) * 2 * ln(1 / delta)) AS r FROM scan),
best AS (SELECT *, row_number() OVER (PARTITION BY priority, eps, delta, d ORDER BY n * w, n) AS pick FROM sized)
SELECT priority, eps, delta, d::INT AS d, n::INT AS n_samples, w::INT AS sample_rows, (n * w)::BIGINT AS rows_shuffled, ceil(r - 1e-9)::INT AS min_votes, ceil(n - r + 1 - 1e-9)::INT AS window_votes, round(phi, 6) AS phi FROM best WHERE pick = 1"""


@query("plan_grid", _PLAN_SQL)
def plan_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best plans for the orders of every priority."""
    return workloads.best_plans(_measured(spark, sf_dir, _PLANS, "eps double, delta double")).withColumn("phi", r6("phi"))


_INVERSE = [(46, 9000, 0.05, 0.01), (64, 20000, 0.05, 0.01), (160, 9000, 0.05, 0.01), (64, 3000, 0.1, 0.1)]


def _inverse(p: int, m: int, eps: float, delta: float, d: int) -> tuple:
    def known(make: Callable, *settings, **options):
        try:
            return make(*settings, **options)
        except params.InfeasiblePlan:
            return None

    return known(params.plan_min_eps, p, m, delta, d), known(params.plan_min_delta, p, m, eps, d), known(params.plan_min_slots, m, eps, delta, d, limit=1000), known(params.plan_min_memory, p, eps, delta, d)


@query(
    "plan_inverse_grid",
    f"""WITH {_MEASURED_SQL}, settings(p, m, eps, delta) AS (VALUES {_values(_INVERSE)}), grid AS (SELECT priority, p, m, eps, delta, d FROM measured, settings),
scan AS (SELECT *, 1 - power((sqrt(2 * ln(1 / delta)) + sqrt(2 * ln(1 / delta) + 4 * (n / 2.0::DOUBLE + 1))) / 2, 2) / n AS phi, exp(d - m * eps * eps / 2) AS low FROM grid, range(1, 1001) t(n))
SELECT priority, p::INT AS p, m::INT AS m, eps, delta, d::INT AS d, round(min(CASE WHEN phi > 0 AND n <= p THEN sqrt(2 * (d + ln(1 / phi)) / m) END), 6) AS best_eps,
  round(min(CASE WHEN n <= p AND n * (1 - low) > n / 2.0::DOUBLE + 1 THEN exp(-power(n * (1 - low) - n / 2.0::DOUBLE - 1, 2) / (2 * n * (1 - low))) END), 6) AS best_delta,
  coalesce(min(CASE WHEN phi > 0 AND phi >= low THEN n END), 0)::INT AS fewest_slots, min(CASE WHEN phi > 0 AND n <= p THEN ceil(2 / (eps * eps) * (d + ln(1 / phi)) - 1e-9) END)::INT AS least_memory
FROM scan GROUP BY ALL""",
)
def plan_inverse_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best accuracy, failure probability, slots and memory for the orders of every priority; no failure probability (null) and no slots (0) where no number of samples up to 1000 is enough."""
    made = _measured(spark, sf_dir, _INVERSE, "p int, m int, eps double, delta double").withColumn("_of", F.udf(_inverse, "best_eps double, best_delta double, fewest_slots int, least_memory int")("p", "m", "eps", "delta", "d"))
    return made.select("priority", "p", "m", "eps", "delta", "d", r6("_of.best_eps").alias("best_eps"), r6("_of.best_delta").alias("best_delta"), F.coalesce("_of.fewest_slots", F.lit(0)).alias("fewest_slots"), "_of.least_memory")


_SIZES = [(0.05, 0.01), (0.05, 0.0257), (0.1, 0.1), (0.02, 0.05)]


@query("sample_size_grid", f"WITH {_MEASURED_SQL}, grid(eps, phi) AS (VALUES {_values(_SIZES)}) SELECT priority, eps, d, phi, ceil(2 / (eps * eps) * (d + ln(1 / phi)) - 1e-9)::BIGINT AS w FROM measured, grid")
def sample_size_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _measured(spark, sf_dir, _SIZES, "eps double, phi double").select("priority", "eps", "d", "phi", F.udf(params.sample_size_itemsets, "long")("eps", "d", "phi").alias("w"))


@query("topk_size_grid", f"WITH {_MEASURED_SQL}, grid(eps, phi) AS (VALUES {_values(_SIZES)}) SELECT priority, eps, d, phi, ceil(8 / (eps * eps) * (d + ln(1 / phi)) - 1e-9)::BIGINT AS w FROM measured, grid")
def topk_size_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _measured(spark, sf_dir, _SIZES, "eps double, phi double").select("priority", "eps", "d", "phi", F.udf(params.sample_size_topk, "long")("eps", "d", "phi").alias("w"))


_RULE_SIZES = [(0.05, 0.1, 0.5, 0.01), (0.1, 0.2, 0.4, 0.1), (0.1, 0.3, 0.5, 0.1)]


@query(
    "rule_size_grid",
    f"""WITH {_MEASURED_SQL}, grid(eps, theta, gamma, phi) AS (VALUES {_values(_RULE_SIZES)}), k AS (SELECT *, eps / greatest(theta, gamma) / 4 AS eta FROM measured, grid), p AS (SELECT *, theta * (1 - eta) / (1 + eta) AS low FROM k)
SELECT priority, eps, theta, gamma, d::INT AS d, phi, ceil((d * ln(1 / low) + ln(1 / phi)) / (eta * eta * low) - 1e-9)::BIGINT AS w FROM p""",
)
def rule_size_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = _measured(spark, sf_dir, _RULE_SIZES, "eps double, theta double, gamma double, phi double")
    return made.select("priority", "eps", "theta", "gamma", "d", "phi", F.udf(params.sample_size_rules, "long")("eps", "theta", "gamma", "d", "phi").alias("w"))


#: Samples, accuracy, rows a sample, good samples; the chance that a sample is bad follows from the rows and the measured d.
_FAIL = [(45, 0.05, 12000, 23), (24, 0.1, 3000, 12), (154, 0.05, 12000, 78)]


@query(
    "vote_failure_grid",
    f"""WITH {_MEASURED_SQL}, grid(n, eps, w, q) AS (VALUES {_values(_FAIL)}), bad AS (SELECT *, least(1, exp(d - w * eps * eps / 2)) AS phi FROM measured, grid)
SELECT priority, n::INT AS n, eps, w::INT AS w, d, round(phi, 6) AS phi, q::INT AS q, CASE WHEN q >= n * (1 - phi) THEN 1 ELSE round(exp(-n * (1 - phi) * power(1 - q / (n * (1 - phi)), 2) / 2), 6) END::DOUBLE AS bound FROM bad""",
)
def vote_failure_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    bad = F.udf(lambda eps, d, w: min(1.0, params.phi_min("itemsets", eps, d, w)), "double")
    made = _measured(spark, sf_dir, _FAIL, "n int, eps double, w int, q int").withColumn("phi", bad("eps", "d", "w"))
    return made.select("priority", "n", "eps", "w", "d", r6("phi").alias("phi"), "q", r6(F.udf(params.vote_failure_bound, "double")("n", "phi", "q")).alias("bound"))


# ---------------------------------------------------------------- the vote miner

_TYPES = params.plan_min_transfer(0.05, 0.01, 6, theta=0.12)
_DAYS = params.plan_min_transfer(0.1, 0.1, 5, theta=0.12)
_TOP = params.plan_min_transfer(0.1, 0.1, 6, kind="topk", k=10)
_RULE = params.plan_min_transfer(0.1, 0.1, 6, kind="rules", theta=0.2, gamma=0.4)
_MIXED = params.plan_min_transfer(0.05, 0.01, 22, theta=0.06)
_MIXED_TOP = params.plan_min_transfer(0.1, 0.1, 22, kind="topk", k=25)
_MIXED_RULE = params.plan_min_transfer(0.1, 0.1, 22, kind="rules", theta=0.3, gamma=0.5)
_SINGLE = params.plan_single(0.05, 0.01, 6, theta=0.12)


def types_mined(spark: SparkSession, sf_dir: str, theta: float = 0.12, mode: str = "hashed", **options) -> api.Mined:
    return api.mine_itemsets(basket(spark, sf_dir, "order_types"), theta, 0.05, 0.01, d_upper=6, mode=mode, **options)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(types_mined(spark, sf_dir).result)


QUERIES["vote_itemsets_types"] = flagship
ORACLE_SQL["vote_itemsets_types"] = oracle.voted("order_types", _TYPES, 0.12 - 0.025)


def _miner(kind: str) -> None:
    @query(f"vote_itemsets_types_{kind}", ORACLE_SQL["vote_itemsets_types"])
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return shown_votes(types_mined(spark, sf_dir, miner=kind).result)


for _kind in ("growth", "levelwise", "dataframe"):
    _miner(_kind)


@query("vote_by_lead_types", ORACLE_SQL["vote_itemsets_types"])
def vote_by_lead_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    mined = types_mined(spark, sf_dir)
    return shown_votes(vote.estimate_by_lead(mined.local, mined.plan))


@query("vote_sql_types", ORACLE_SQL["vote_itemsets_types"])
def vote_sql_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    mined = types_mined(spark, sf_dir)
    mined.local.createOrReplaceTempView("local_itemsets")
    return shown_votes(spark.sql(fx.vote_sql(mined.plan)).withColumn("votes", F.col("votes").cast("int")))


@query(
    "draws_check",
    f"SELECT s::INT AS sample_id, count(*) AS distinct_rows, sum(k)::BIGINT AS sample_rows FROM (SELECT s, ('0x' || substr(md5('1:' || s || ':' || j), 1, 15))::BIGINT % (SELECT count(*) FROM ({oracle.VIEW_SQL['order_types']})) AS i, count(*) AS k FROM range({_TYPES.n_samples}) a(s), range({_TYPES.sample_rows}) b(j) GROUP BY 1, 2) GROUP BY 1",
)
def draws_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Different and all transactions of each sample that is drawn from the orders."""
    drawn = sampling.draw_samples(basket(spark, sf_dir, "order_types"), _TYPES, 1, "hashed")
    return drawn.groupBy("sample_id").agg(F.count("*").alias("distinct_rows"), F.sum("mult").cast("long").alias("sample_rows"))


@query(
    "local_itemsets_types",
    oracle.voted("order_types", _TYPES, 0.095, tail=f"SELECT s::INT AS sample_id, itemset, cnt FROM counted JOIN name USING (w) WHERE cnt >= {params.at_least(0.095, _TYPES.sample_rows)}"),
)
def local_itemsets_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return types_mined(spark, sf_dir).local.select("sample_id", fx.itemset_key(F.col("items")).alias("itemset"), "cnt")


@query("vote_itemsets_userday", oracle.voted("user_day_events", _DAYS, 0.12 - 0.05))
def vote_itemsets_userday(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_itemsets(basket(spark, sf_dir, "user_day_events"), 0.12, 0.1, 0.1, d_upper=5, mode="hashed").result)


@query("single_sample_types", oracle.voted("order_types", _SINGLE, 0.12 - 0.025))
def single_sample_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_single(basket(spark, sf_dir, "order_types"), 0.12, 0.05, 0.01, d_upper=6, mode="hashed").result)


@query("vote_topk_types", oracle.topk("order_types", _TOP, 10))
def vote_topk_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_topk(basket(spark, sf_dir, "order_types"), 10, 0.1, 0.1, d_upper=6, mode="hashed").result)


@query("vote_rules_types", oracle.rules("order_types", _RULE))
def vote_rules_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_rules(api.mine_rules(basket(spark, sf_dir, "order_types"), 0.2, 0.4, 0.1, 0.1, d_upper=6, mode="hashed").result)


def _recount_sql() -> str:
    inner = oracle.voted("order_types", _TYPES, 0.095, tail="")
    head = inner[: inner.index("out AS (")]
    w, half = float(_TYPES.sample_rows), _TYPES.eps / 2
    return f"""{head} kept AS (SELECT w FROM local GROUP BY w HAVING count(*) >= {_TYPES.min_votes}),
again AS (SELECT s, w, round(cnt / {w}::DOUBLE, 12) AS f FROM counted JOIN kept USING (w)),
out AS (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({oracle.windowed('again', 'w', 'f', _TYPES)}))
{oracle.VOTED_TAIL}"""


@query("recount_types", _recount_sql())
def recount_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(types_mined(spark, sf_dir, recount=True).result)


@query("draw_then_build_types", ORACLE_SQL["vote_itemsets_types"])
def draw_then_build_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same answer without building all transactions: ids first, then only the drawn orders' lines."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(table(spark, sf_dir, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    ids = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid")).distinct()
    samples = sampling.draw_then_build(lines, "l_orderkey", "p_type", ids, _TYPES, mode="hashed")
    local = miners.mine_samples(samples, _TYPES, 0.12 - 0.025)
    return shown_votes(vote.estimate(vote.vote(local, _TYPES), _TYPES))


@query("vote_itemsets_mixed", oracle.wide_voted("order_mixed", _MIXED, 0.09))
def vote_itemsets_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Main workload: transactions with ten items on average."""
    return shown_votes(api.mine_itemsets(basket(spark, sf_dir, "order_mixed"), 0.09, d_upper=22, mode="hashed").result)


@query("draw_then_build_mixed", oracle.wide_voted("order_mixed", _MIXED, 0.12))
def draw_then_build_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    ids = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("tid")).distinct()
    return shown_votes(api.mine_lines(mixed_lines(spark, sf_dir), "l_orderkey", "item", 0.12, d_upper=22, ids=ids, mode="hashed").result)


@query("recount_mixed", oracle.wide_recount("order_mixed", _MIXED, 0.12))
def recount_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_itemsets(basket(spark, sf_dir, "order_mixed"), 0.12, d_upper=22, mode="hashed", recount=True).result)


@query("vote_topk_mixed", oracle.wide_topk("order_mixed", _MIXED_TOP, 25, 0.2))
def vote_topk_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_topk(basket(spark, sf_dir, "order_mixed"), 25, 0.1, 0.1, d_upper=22, mode="hashed").result)


@query("vote_rules_mixed", oracle.wide_rules("order_mixed", _MIXED_RULE))
def vote_rules_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_rules(api.mine_rules(basket(spark, sf_dir, "order_mixed"), 0.3, 0.5, 0.1, 0.1, d_upper=22, mode="hashed").result)


@query("vote_itemsets_brands", oracle.wide_voted("order_brands", params.plan_min_transfer(0.05, 0.01, 12), 0.09))
def vote_itemsets_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shown_votes(api.mine_itemsets(basket(spark, sf_dir, "order_brands"), 0.09, d_upper=12, mode="hashed").result)


_CODES = params.plan_min_transfer(0.1, 0.1, 12, theta=0.12)


@query("vote_codes_brands", oracle.wide_voted("order_brands", _CODES, 0.12))
def vote_codes_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mining over dictionary codes, decoded at the end; rows are numbered by tid, whatever their codes."""
    coded, words = transactions.encode(basket(spark, sf_dir, "order_brands"))
    return shown_votes(transactions.decode(api.mine_itemsets(coded, 0.12, 0.1, 0.1, d_upper=12, mode="hashed").result, words))


def _sizes(mode: str) -> None:
    """What SQL knows of draws it cannot repeat: how many samples, that each holds exactly w rows, and none that the table lacks."""

    @query(f"sample_sizes_{mode}", f"SELECT s::INT AS sample_id, {_TYPES.sample_rows}::BIGINT AS sample_rows, 0::BIGINT AS strangers FROM range({_TYPES.n_samples}) t(s)")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        tx = basket(spark, sf_dir, "order_types")
        drawn = sampling.draw_samples(tx, _TYPES, 1, mode)
        known = tx.select("tid", F.col("items").alias("own"))
        return drawn.join(known, "tid", "left").groupBy("sample_id").agg(F.sum("mult").cast("long").alias("sample_rows"), F.count_if(~F.col("items").eqNullSafe(F.col("own"))).alias("strangers"))


_NO_VIOLATIONS = "SELECT unnest(['1_missed', '2_forbidden', '3a_error', '3b_outside', '3c_width']) AS property, 0::BIGINT AS violations"


def _kept_promise(mode: str) -> None:
    """The guarantee is the twin: no violation, by whichever way samples are drawn."""

    @query(f"vote_{mode}_check", _NO_VIOLATIONS)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return quality.check_itemsets(types_mined(spark, sf_dir, mode=mode).result, _truth(spark, sf_dir, 0.07), 0.12, 0.05)


for _mode in ("onepass", "partitioned"):
    _sizes(_mode)
for _mode in ("onepass", "partitioned", "poisson"):
    _kept_promise(_mode)


# ---------------------------------------------------------------- accuracy

_OUT = oracle.voted("order_types", _TYPES, 0.095, tail=", ")
_PAIRED = f"{_OUT[:-2].rstrip().rstrip(',')}, both_ AS (SELECT w, cnt, cnt / n AS f, freq_est, lo, hi FROM fi LEFT JOIN out USING (w), size)"


def _truth(spark: SparkSession, sf_dir: str, theta: float) -> DataFrame:
    return exact.growth_library(basket(spark, sf_dir, "order_types"), theta)


@query(
    "approx_check_types",
    f"""{_PAIRED} SELECT unnest(['1_missed', '2_forbidden', '3a_error', '3b_outside', '3c_width']) AS property, unnest([
  count(*) FILTER (freq_est IS NULL AND f >= 0.12::DOUBLE - 1e-9), count(*) FILTER (freq_est IS NOT NULL AND f < 0.07::DOUBLE - 1e-9), count(*) FILTER (freq_est IS NOT NULL AND abs(f - freq_est) > 0.05::DOUBLE + 1e-9),
  count(*) FILTER (freq_est IS NOT NULL AND NOT (lo <= f + 1e-9 AND f <= hi + 1e-9)), count(*) FILTER (hi - lo > 0.1::DOUBLE + 1e-9)]) AS violations FROM both_""",
)
def approx_check_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.check_itemsets(types_mined(spark, sf_dir).result, _truth(spark, sf_dir, 0.07), 0.12, 0.05)


def _afp_sql(theta: float) -> str:
    out = oracle.voted("order_types", _TYPES, theta - 0.025, tail=", ")[:-2].rstrip()
    return f"""SELECT * FROM ({out}, both_ AS (SELECT cnt, freq_est FROM fi LEFT JOIN out USING (w))
SELECT {theta}::DOUBLE AS theta, count(*) FILTER (cnt >= {oracle.least(theta)}) AS real_fi, count(*) FILTER (cnt >= {oracle.least(theta)} AND freq_est IS NULL) AS missed,
  count(*) FILTER (freq_est IS NOT NULL AND cnt >= {oracle.least(theta - 0.05)} AND cnt < {oracle.least(theta)}) AS afp, count(*) FILTER (cnt >= {oracle.least(theta - 0.05)} AND cnt < {oracle.least(theta)}) AS max_afp,
  count(*) FILTER (freq_est IS NOT NULL AND cnt < {oracle.least(theta - 0.05)}) AS forbidden FROM both_)"""


@query("afp_table_types", " UNION ALL ".join(_afp_sql(t) for t in workloads.THETAS))
def afp_table_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workloads.false_positive_table(spark, sf_dir, "order_types", d_upper=6, mode="hashed").drop("afp_share")


def _six_sql(value: str, prefix: str) -> str:
    q = lambda p: f"quantile_cont({value}, {p})"
    return f"round(min({value}), 6) AS {prefix}_min, round({q(0.25)}, 6) AS {prefix}_q1, round({q(0.5)}, 6) AS {prefix}_median, round({q(0.75)}, 6) AS {prefix}_q3, round(max({value}), 6) AS {prefix}_max, round(avg({value}), 6) AS {prefix}_mean"


def _rounded(frame: DataFrame) -> DataFrame:
    return frame.select(*[r6(c).alias(c) if t == "double" else F.col(c) for c, t in frame.dtypes])


@query("freq_error_types", f"{_PAIRED} SELECT count(*) AS itemsets, {_six_sql('abs(freq_est - f)', 'err')} FROM both_ WHERE freq_est IS NOT NULL")
def freq_error_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(quality.frequency_error(types_mined(spark, sf_dir).result, _truth(spark, sf_dir, 0.01)))


@query("interval_width_types", f"{_PAIRED} SELECT count(*) AS itemsets, {_six_sql('(hi - lo)', 'width')}, count(*) FILTER (hi - lo > 0.1::DOUBLE + 1e-9) AS too_wide FROM both_ WHERE freq_est IS NOT NULL")
def interval_width_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(quality.interval_width(types_mined(spark, sf_dir).result, 0.05))


@query("coverage_types", f"{_PAIRED} SELECT count(*) AS itemsets, count(*) FILTER (lo <= f + 1e-9 AND f <= hi + 1e-9) AS covered FROM both_ WHERE freq_est IS NOT NULL")
def coverage_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.coverage(types_mined(spark, sf_dir).result, _truth(spark, sf_dir, 0.01))


@query("vote_margins_types", f"{_OUT[:-2].rstrip()} SELECT itemset, votes::INT AS votes, {_TYPES.min_votes} AS min_votes, (votes - {_TYPES.min_votes})::INT AS margin FROM out JOIN name USING (w)")
def vote_margins_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    mined = types_mined(spark, sf_dir)
    return quality.vote_margins(mined.result, mined.plan).withColumn("itemset", fx.itemset_key(F.col("items"))).drop("items")


_TOPK_OUT = oracle.topk("order_types", _TOP, 10)


@query(
    "topk_check_types",
    f"""{_TOPK_OUT[: _TOPK_OUT.index(oracle.VOTED_TAIL)]}, cut AS (SELECT min(cnt) / any_value(n) AS t FROM (SELECT cnt FROM fi ORDER BY cnt DESC LIMIT 10), size),
both_ AS (SELECT cnt / n AS f, freq_est, lo, hi, t FROM fi LEFT JOIN out USING (w), size, cut)
SELECT unnest(['1_missed', '2_forbidden', '3a_error', '3b_outside', '3c_width']) AS property, unnest([
  count(*) FILTER (freq_est IS NULL AND f >= t - 1e-9), count(*) FILTER (freq_est IS NOT NULL AND f < t - 0.1::DOUBLE - 1e-9), count(*) FILTER (freq_est IS NOT NULL AND abs(f - freq_est) > 0.1::DOUBLE + 1e-9),
  count(*) FILTER (freq_est IS NOT NULL AND NOT (lo <= f + 1e-9 AND f <= hi + 1e-9)), count(*) FILTER (hi - lo > 0.2::DOUBLE + 1e-9)]) AS violations FROM both_""",
)
def topk_check_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = api.mine_topk(basket(spark, sf_dir, "order_types"), 10, 0.1, 0.1, d_upper=6, mode="hashed").result
    return quality.check_topk(found, _truth(spark, sf_dir, 0.01), 10, 0.1)


_RULES_OUT = oracle.rules("order_types", _RULE)
_RULES_BOTH = f"""{_RULES_OUT[: _RULES_OUT.index(oracle.RULES_TAIL)]}, truth AS (SELECT a.w AS aw, z.w - a.w AS bw, z.cnt / n AS f, z.cnt / a.cnt::DOUBLE AS c FROM fi z JOIN fi a ON (z.w & a.w) = a.w AND a.w < z.w, size),
both_ AS (SELECT * FROM truth LEFT JOIN out USING (aw, bw))"""


@query(
    "rule_check_types",
    f"""{_RULES_BOTH} SELECT unnest(['1_missed', '2_rare', '3_frequency', '4_weak', '5_confidence']) AS property, unnest([
  count(*) FILTER (freq_est IS NULL AND f >= 0.2::DOUBLE - 1e-9 AND c >= 0.4::DOUBLE - 1e-9), count(*) FILTER (freq_est IS NOT NULL AND f < 0.1::DOUBLE - 1e-9),
  count(*) FILTER (freq_est IS NOT NULL AND (abs(f - freq_est) > 0.1::DOUBLE + 1e-9 OR NOT (f_lo <= f + 1e-9 AND f <= f_hi + 1e-9) OR f_hi - f_lo > 0.2::DOUBLE + 1e-9)), count(*) FILTER (freq_est IS NOT NULL AND c < 0.3::DOUBLE - 1e-9),
  count(*) FILTER (freq_est IS NOT NULL AND (abs(c - conf_est) > 0.1::DOUBLE + 1e-9 OR NOT (c_lo <= c + 1e-9 AND c <= c_hi + 1e-9) OR c_hi - c_lo > 0.2::DOUBLE + 1e-9))]) AS violations FROM both_""",
)
def rule_check_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = api.mine_rules(basket(spark, sf_dir, "order_types"), 0.2, 0.4, 0.1, 0.1, d_upper=6, mode="hashed").result
    return quality.check_rules(found, exact.exact_rules(_truth(spark, sf_dir, 0.1), 0.3), 0.2, 0.4, 0.1)


@query("confidence_error_types", f"{_RULES_BOTH} SELECT count(*) AS rules, {_six_sql('abs(conf_est - c)', 'err')}, {_six_sql('(c_hi - c_lo)', 'width')} FROM both_ WHERE freq_est IS NOT NULL")
def confidence_error_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = api.mine_rules(basket(spark, sf_dir, "order_types"), 0.2, 0.4, 0.1, 0.1, d_upper=6, mode="hashed").result
    return _rounded(quality.confidence_error(found, exact.exact_rules(_truth(spark, sf_dir, 0.05), 0.01)))


_ACCURACY_TAIL = f"""SELECT {{theta}}::DOUBLE AS theta, count(*) AS itemsets, {_six_sql('abs(freq_est - cnt / n)', 'err')}, {_six_sql('(hi - lo)', 'width')}, count(*) FILTER (hi - lo > 0.1::DOUBLE + 1e-9) AS too_wide FROM {{source}} WHERE freq_est IS NOT NULL AND cnt IS NOT NULL"""


def _wide_afp_tail(theta: float) -> str:
    hit, band = oracle.wide_least(theta), oracle.wide_least(theta - 0.05)
    return f"""SELECT {theta}::DOUBLE AS theta, count(*) FILTER (cnt >= {hit}) AS real_fi, count(*) FILTER (cnt >= {hit} AND freq_est IS NULL) AS missed,
  count(*) FILTER (freq_est IS NOT NULL AND cnt >= {band} AND cnt < {hit}) AS afp, count(*) FILTER (cnt >= {band} AND cnt < {hit}) AS max_afp,
  count(*) FILTER (freq_est IS NOT NULL AND coalesce(cnt, 0) < {band}) AS forbidden,
  round(count(*) FILTER (freq_est IS NOT NULL AND cnt >= {band} AND cnt < {hit}) / nullif(count(*) FILTER (cnt >= {band} AND cnt < {hit}), 0), 6) AS afp_share FROM {{source}}"""


@query("afp_table_mixed", oracle.wide_accuracy("order_mixed", _MIXED, workloads.THETAS, _wide_afp_tail))
def afp_table_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The published table of allowed false positives, at its four thresholds."""
    return workloads.false_positive_table(spark, sf_dir, "order_mixed", d_upper=22, mode="hashed").withColumn("afp_share", r6("afp_share"))


@query("accuracy_vs_theta_mixed", oracle.wide_accuracy("order_mixed", _MIXED, workloads.THETAS, lambda theta: _ACCURACY_TAIL.replace("{theta}", str(theta))))
def accuracy_vs_theta_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Errors and interval widths at the four thresholds, for every itemset of the answer."""
    return _rounded(workloads.accuracy_vs_theta(spark, sf_dir, "order_mixed", d_upper=22, mode="hashed"))


@query("guarantee_runs_types", "SELECT s::INT AS seed, 0::BIGINT AS violations FROM range(1, 21) t(s)")
def guarantee_runs_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Twenty runs, none with a violation (delta allows one in ten)."""
    return workloads.guarantee_runs(spark, sf_dir, "order_types", 0.12, 0.1, 0.1, range(1, 21)).select("seed", "violations")


_GRID_SQL = "SELECT view, theta, eps, delta, 3::BIGINT AS runs, 0::BIGINT AS failed_runs, 0::DOUBLE AS failure_rate FROM (VALUES ('order_types'), ('user_day_events')) v(view), (VALUES (0.12::DOUBLE), (0.15::DOUBLE)) t(theta), (VALUES (0.05::DOUBLE), (0.1::DOUBLE)) e(eps), (VALUES (0.01::DOUBLE), (0.1::DOUBLE)) d(delta)"


@query("guarantee_grid", _GRID_SQL)
def guarantee_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Runs and failures over views, thresholds, eps and delta; the promise, and the twin, is that none fails more often than delta."""
    return workloads.guarantee_grid(spark, sf_dir, ("order_types", "user_day_events"), (0.12, 0.15), (0.05, 0.1), (0.01, 0.1), range(1, 4))


# ---------------------------------------------------------------- operators around the methods

_FI_LEN = f"{oracle.masks('order_types')}, hit AS (SELECT w, cnt, len, cnt >= {oracle.least(0.12)} AS real FROM fi JOIN name USING (w) WHERE cnt >= {oracle.least(0.07)})"


def _fi_len(spark: SparkSession, sf_dir: str) -> DataFrame:
    tx = basket(spark, sf_dir, "order_types")
    least = params.at_least(0.12, tx.count())
    return exact.growth_library(tx, 0.07).select(F.size("items").alias("len"), (F.col("cnt") >= least).alias("real"), "cnt")


@query("rollup_fi_by_length", f"{_FI_LEN} SELECT len::INT AS len, real, count(*) AS itemsets FROM hit GROUP BY ROLLUP (len, real)")
def rollup_fi_by_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fi_len(spark, sf_dir).rollup("len", "real").agg(F.count("*").alias("itemsets"))


@query("cube_afp", f"{_FI_LEN} SELECT len::INT AS len, real, count(*) AS itemsets, max(cnt)::BIGINT AS best FROM hit GROUP BY CUBE (len, real)")
def cube_afp(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _fi_len(spark, sf_dir).cube("len", "real").agg(F.count("*").alias("itemsets"), F.max("cnt").alias("best"))


@query(
    "grouping_sets_cost",
    f"""WITH c AS (SELECT 'order_types' AS view, len(items)::INT AS len FROM ({oracle.VIEW_SQL['order_types']}) UNION ALL SELECT 'user_day_events', len(items)::INT FROM ({oracle.VIEW_SQL['user_day_events']}))
SELECT view, len, grouping(view, len)::INT AS level, count(*) AS n, sum((1::BIGINT << len) - 1)::BIGINT AS pairs FROM c GROUP BY GROUPING SETS ((view), (len), ())""",
)
def grouping_sets_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs that subset counting makes, by view, by length, and in all."""
    sizes = workloads.union(basket(spark, sf_dir, v).select(F.lit(v).alias("view"), F.size("items").alias("len")) for v in ("order_types", "user_day_events"))
    sizes.createOrReplaceTempView("basket_sizes")
    return spark.sql("SELECT view, len, cast(grouping_id(view, len) AS int) AS level, count(*) AS n, sum(shiftleft(1L, len) - 1) AS pairs FROM basket_sizes GROUP BY GROUPING SETS ((view), (len), ())")


@query("pivot_afp", f"{_FI_LEN} SELECT len::INT AS len, count(*) FILTER (real) AS real_fi, count(*) FILTER (NOT real) AS band FROM hit GROUP BY 1")
def pivot_afp(spark: SparkSession, sf_dir: str) -> DataFrame:
    wide = _fi_len(spark, sf_dir).groupBy("len").pivot("real", [True, False]).agg(F.count(F.lit(1)))
    return wide.select("len", F.coalesce("true", F.lit(0)).alias("real_fi"), F.coalesce("false", F.lit(0)).alias("band"))


@query("best_per_length", f"{_FI_LEN} SELECT itemset, len::INT AS len, cnt FROM (SELECT *, row_number() OVER (PARTITION BY len ORDER BY cnt DESC, itemset) AS r FROM hit JOIN name USING (w, len)) WHERE r <= 2")
def best_per_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact.growth_library(basket(spark, sf_dir, "order_types"), 0.07).select(fx.itemset_key(F.col("items")).alias("itemset"), F.size("items").alias("len"), "cnt")
    return found.withColumn("r", F.row_number().over(Window.partitionBy("len").orderBy(F.desc("cnt"), "itemset"))).where("r <= 2").drop("r")


@query(
    "asof_last_event",
    """SELECT p.event_id, l.event_type AS before_type FROM (SELECT * FROM events WHERE event_type = 'purchase') p
ASOF LEFT JOIN (SELECT user_id, ts, max(event_type) AS event_type FROM events WHERE event_type <> 'purchase' GROUP BY 1, 2) l ON p.user_id = l.user_id AND p.ts > l.ts""",
)
def asof_last_event(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last other event of the user before each purchase; at equal times the largest type counts, strictly earlier only."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    at = e.groupBy("user_id", "ts").agg(F.max(F.when(F.col("event_type") != "purchase", F.col("event_type"))).alias("other"), F.collect_list(F.when(F.col("event_type") == "purchase", F.col("event_id"))).alias("bought"))
    before = Window.partitionBy("user_id").orderBy("ts").rowsBetween(Window.unboundedPreceding, -1)
    return at.withColumn("before_type", F.last("other", ignorenulls=True).over(before)).select(F.explode("bought").alias("event_id"), "before_type")


@query(
    "session_baskets",
    """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g)
SELECT user_id, min(ts) AS start, count(*) AS events, list_aggregate(list_sort(list(DISTINCT event_type)), 'string_agg', '|') AS itemset FROM s GROUP BY user_id, session""",
)
def session_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    e = e.withColumn("fresh", F.when(F.col("ts") - F.lag("ts").over(w) <= F.expr("INTERVAL 30 MINUTES"), 0).otherwise(1)).withColumn("session", F.sum("fresh").over(w))
    return e.groupBy("user_id", "session").agg(F.min("ts").alias("start"), F.count("*").alias("events"), F.array_join(F.array_sort(F.collect_set("event_type")), "|").alias("itemset")).drop("session")


@query(
    "sliding_baskets",
    "SELECT event_id, list_aggregate(list_sort(list_distinct(list(event_type) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 21600 PRECEDING AND CURRENT ROW))), 'string_agg', '|') AS itemset FROM (SELECT event_id, user_id, event_type, date_trunc('second', ts) AS ts FROM events)",
)
def sliding_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.date_trunc("second", "ts").cast("timestamp").cast("long").alias("at"))
    w = Window.partitionBy("user_id").orderBy("at").rangeBetween(-21600, 0)
    return e.select("event_id", F.array_join(F.array_sort(F.collect_set("event_type").over(w)), "|").alias("itemset"))


@query(
    "interval_join_events",
    "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'",
)
def interval_join_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A click and a purchase of one user within two hours: equi-joined on user and two-hour bucket, then on the times."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    slot = (F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(7_200_000_000)).cast("long")
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("first_id"), F.col("ts").alias("a_ts"), "user_id", F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("second_id"), F.col("ts").alias("b_ts"), "user_id", slot.alias("slot"))
    near = (F.col("b_ts") > F.col("a_ts")) & (F.col("b_ts") <= F.col("a_ts") + F.expr("INTERVAL 2 HOURS"))
    return a.join(b, ["user_id", "slot"]).where(near).select("first_id", "second_id")


@query("json_kinds", f"WITH {oracle.tx('user_day_kinds')} SELECT item, count(*) AS cnt FROM (SELECT unnest(items) AS item FROM tx) GROUP BY 1")
def json_kinds(spark: SparkSession, sf_dir: str) -> DataFrame:
    return basket(spark, sf_dir, "user_day_kinds").select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt"))


@query("order_context_items", f"WITH {oracle.tx('order_context')} SELECT item, count(*) AS cnt FROM (SELECT unnest(items) AS item FROM tx) GROUP BY 1")
def order_context_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return basket(spark, sf_dir, "order_context").select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("cnt"))


@query("label_items")
def label_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return basket(spark, sf_dir, "label_items").select("tid", fx.itemset_key(F.col("items")).alias("itemset"))


@query("subset_table_function", f"WITH {oracle.tx('order_types')}, occ AS (SELECT tid, unnest(items) AS a FROM tx) SELECT itemset, count(*) AS cnt FROM (SELECT a AS itemset FROM occ UNION ALL SELECT x.a || '|' || y.a FROM occ x JOIN occ y ON x.tid = y.tid AND x.a < y.a) GROUP BY 1")
def subset_table_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    fx.register(spark)
    basket(spark, sf_dir, "order_types").createOrReplaceTempView("type_baskets")
    return spark.sql("SELECT array_join(subset, '|') AS itemset, count(*) AS cnt FROM (SELECT subsets_of(items, 2) AS every FROM type_baskets) LATERAL VIEW explode(every) AS subset GROUP BY 1")


# ---------------------------------------------------------------- streams


def _event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = streams.read_events(spark, f"{sf_dir}/events.parque[t]", schema)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


@query("stream_tumbling", "SELECT user_id, date_trunc('day', ts)::TIMESTAMP AS start, list_aggregate(list_sort(list(DISTINCT event_type)), 'string_agg', '|') AS itemset FROM events GROUP BY 1, 2")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = streams.run_available(streams.tumbling_baskets(_event_stream(spark, sf_dir)), "complete")
    return done.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.array_join("items", "|").alias("itemset"))


@query("stream_dedupe", "SELECT event_type, count(DISTINCT event_id) AS events FROM events GROUP BY 1")
def stream_dedupe(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = streams.run_available(streams.distinct_events(_event_stream(spark, sf_dir)))
    return done.groupBy("event_type").agg(F.count("*").alias("events"))


@query(
    "stream_sessions",
    """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS stop, list_aggregate(list_sort(list(DISTINCT event_type)), 'string_agg', '|') AS itemset, count(*) AS events FROM s GROUP BY user_id, session""",
)
def stream_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All sessions, those still open when the input ends too."""
    done = streams.run_available(streams.session_baskets(_event_stream(spark, sf_dir)), "complete")
    return done.select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), F.col("stop").cast("timestamp_ntz").alias("stop"), F.array_join("items", "|").alias("itemset"), "events")


@query("stream_reservoirs", "SELECT s::INT AS sample_id, (SELECT count(*) FROM events) AS seen, 50 AS rows, 0::BIGINT AS strangers FROM range(3) t(s)")
def stream_reservoirs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three samples of fifty events each over the whole stream; SQL knows their sizes and that nothing else is in them."""
    shards = streams.run_available(streams.reservoirs(_event_stream(spark, sf_dir), 3, 50), "update")
    known = table(spark, sf_dir, "events").agg(F.collect_set("event_type").alias("known"))  # one row
    merged = streams.merged_reservoirs(shards, 50).crossJoin(known)
    return merged.select("sample_id", "seen", F.size("slots").alias("rows"), F.size(F.array_except("slots", "known")).cast("long").alias("strangers"))


# ---------------------------------------------------------------- costs and synthetic data


@query(
    "shuffle_cost_types",
    oracle.voted(
        "order_types", _TYPES, 0.095,
        tail=f"""SELECT (SELECT count(*) FROM (SELECT DISTINCT s, idx FROM (SELECT s, ('0x' || substr(md5('1:' || s || ':' || j), 1, 15))::BIGINT % (SELECT count(*) FROM tx) AS idx FROM range({_TYPES.n_samples}) a(s), range({_TYPES.sample_rows}) b(j)))) AS distinct_rows,
  (SELECT sum(k) FROM drawn)::BIGINT AS sample_rows, (SELECT count(*) FROM local) AS local_itemsets, (SELECT count(DISTINCT w) FROM local) AS keys, {_TYPES.rows_shuffled}::BIGINT AS planned_rows""",
    ),
)
def shuffle_cost_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return costs.shuffled(types_mined(spark, sf_dir))


@query("keys_per_reducer_types", oracle.voted("order_types", _TYPES, 0.095, tail="SELECT count(DISTINCT w) AS keys, 1 AS every_key_once FROM local"))
def keys_per_reducer_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The keys of stage 2, as its shuffle deals them over eight reducers."""
    return costs.keys_per_reducer(types_mined(spark, sf_dir).local, 8).agg(F.sum("keys").alias("keys"), F.when(F.count_distinct("reducer") == F.count("*"), 1).otherwise(0).alias("every_key_once"))


@query("stage_costs", "SELECT unnest(['profile', 'stage1_map', 'stage1_shuffle', 'stage1_reduce', 'stage2_shuffle', 'stage2_reduce']) AS segment, true AS measured")
def stage_costs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segments of a run from Spark's own stage metrics; SQL knows their names."""
    rows = costs.segments(basket(spark, sf_dir, "order_types"), 0.12)
    return spark.createDataFrame([(r["segment"], r["seconds"] >= 0) for r in rows], "segment string, measured boolean")


def _synthetic(name: str, long: bool) -> None:
    @query(name, _NO_VIOLATIONS)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The published generator settings at the published accuracy, held against exact growth: no violation."""
        tx = stored(workloads.synthetic(spark, 50_000, long=long))
        found = api.mine_itemsets(tx, 0.1, 0.05, 0.01).result
        return quality.check_itemsets(found, exact.growth_sharded(tx, 0.05), 0.1, 0.05)


_synthetic("synth_tab1", False)
_synthetic("synth_tab2", True)


@query(
    "patterns_vs_size",
    f"""{oracle.wide_masks('order_mixed')}, {oracle.level_counts('fi', oracle.WHOLE, oracle.wide_least(0.12))}, {oracle.wide_names('fi')}
SELECT (n * times)::BIGINT AS n, (SELECT count(*) FROM fi) AS itemsets, (SELECT max(len) FROM name)::INT AS longest FROM (VALUES (1), (4)) t(times), size""",
)
def patterns_vs_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As many itemsets from four times the data: the time of mining follows the patterns, not n."""
    tx = stored(basket(spark, sf_dir, "order_mixed"))
    rows = tx.count()
    return costs.patterns_by_size(spark, {rows * times: workloads.repeated(tx, times) for times in (1, 4)}, 0.12)


# ---------------------------------------------------------------- relational operators on results


@query("items_without_pairs", f"{oracle.masks('order_types')}, hit AS (SELECT w, cnt, len FROM fi JOIN name USING (w) WHERE cnt >= {oracle.least(0.3)}) SELECT itemset FROM hit JOIN name USING (w) WHERE hit.len = 1 AND NOT EXISTS (SELECT 1 FROM hit up WHERE up.len = 2 AND (up.w & hit.w) = hit.w)")
def items_without_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Anti join: frequent items that are in no frequent pair."""
    found = exact.growth_library(basket(spark, sf_dir, "order_types"), 0.3)
    paired = found.where(F.size("items") == 2).select(F.explode("items").alias("item")).distinct()
    return found.where(F.size("items") == 1).select(F.get("items", 0).alias("item")).join(paired, "item", "left_anti").select(F.col("item").alias("itemset"))


@query(
    "prefix_candidates_mixed",
    f"""{oracle.wide_masks('order_mixed')}, {oracle.level_counts('fi', oracle.WHOLE, oracle.wide_least(0.15))},
two AS (SELECT w FROM fi WHERE bit_count(w) = 2), three AS (SELECT DISTINCT a.w | b.w AS w FROM two a JOIN two b ON bit_count(a.w | b.w) = 3),
whole AS (SELECT w FROM three JOIN item ON ((w >> pos::BIGINT) & 1) = 1 GROUP BY w HAVING count(*) FILTER ((w & ~(1::BIGINT << pos::BIGINT)) IN (SELECT w FROM two)) = 3), {oracle.wide_names('whole')}
SELECT itemset FROM whole JOIN name USING (w)""",
)
def prefix_candidates_mixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prefix self join: triples whose every pair is frequent."""
    pairs = exact.levelwise_exact(basket(spark, sf_dir, "order_mixed"), 0.15, max_len=2).where(F.size("items") == 2)
    return exact.next_candidates(pairs, 3).select(fx.itemset_key(F.col("items")).alias("itemset"))


@query("both_thresholds", f"{oracle.masks('order_types')} SELECT itemset FROM fi JOIN name USING (w) WHERE cnt >= {oracle.least(0.15)}")
def both_thresholds(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Intersection of two answers."""
    tx = basket(spark, sf_dir, "order_types")
    key = lambda theta: exact.growth_library(tx, theta).select(fx.itemset_key(F.col("items")).alias("itemset"))
    return key(0.1).intersect(key(0.15))


@query("lower_threshold_only", f"{oracle.masks('order_types')} SELECT itemset FROM fi JOIN name USING (w) WHERE cnt >= {oracle.least(0.1)} AND cnt < {oracle.least(0.15)}")
def lower_threshold_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Difference of two answers."""
    tx = basket(spark, sf_dir, "order_types")
    key = lambda theta: exact.growth_library(tx, theta).select(fx.itemset_key(F.col("items")).alias("itemset"))
    return key(0.1).exceptAll(key(0.15))


@query("bits_by_length", f"{oracle.masks('order_types')} SELECT bit_count(mask)::INT AS len, bit_or(mask) AS any_of, bit_and(mask) AS all_of, bit_xor(mask) AS odd_of FROM txm GROUP BY 1")
def bits_by_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Transactions as bit masks of the sorted alphabet, aggregated bit by bit."""
    tx = basket(spark, sf_dir, "order_types").select("tid", F.explode("items").alias("item"))
    places = tx.select("item").distinct().withColumn("pos", F.row_number().over(Window.orderBy("item")) - 1)  # the alphabet
    masks = tx.join(F.broadcast(places), "item").groupBy("tid").agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.col("pos"))).alias("mask"))
    return masks.groupBy(F.bit_count("mask").cast("int").alias("len")).agg(F.bit_or("mask").alias("any_of"), F.bit_and("mask").alias("all_of"), F.bit_xor("mask").alias("odd_of"))


@query("best_and_worst_by_length", f"{_FI_LEN} SELECT len::INT AS len, arg_max(itemset, (cnt, itemset)) AS best, arg_min(itemset, (cnt, itemset)) AS worst FROM hit JOIN name USING (w, len) GROUP BY 1")
def best_and_worst_by_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact.growth_library(basket(spark, sf_dir, "order_types"), 0.07).select(fx.itemset_key(F.col("items")).alias("itemset"), F.size("items").alias("len"), "cnt")
    order = F.struct("cnt", "itemset")
    return found.groupBy("len").agg(F.max_by("itemset", order).alias("best"), F.min_by("itemset", order).alias("worst"))


@query(
    "rank_distribution",
    f"{_FI_LEN} SELECT itemset, ntile(4) OVER o AS quarter, round(percent_rank() OVER o, 6) AS percent_rank, round(cume_dist() OVER o, 6) AS cume_dist FROM hit JOIN name USING (w, len) WINDOW o AS (PARTITION BY len ORDER BY cnt DESC, itemset)",
)
def rank_distribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact.growth_library(basket(spark, sf_dir, "order_types"), 0.07).select(fx.itemset_key(F.col("items")).alias("itemset"), F.size("items").alias("len"), "cnt")
    w = Window.partitionBy("len").orderBy(F.desc("cnt"), "itemset")
    return found.select("itemset", F.ntile(4).over(w).alias("quarter"), r6(F.percent_rank().over(w)).alias("percent_rank"), r6(F.cume_dist().over(w)).alias("cume_dist"))


@query("approximate_counts", f"WITH {oracle.tx('order_parts')} SELECT true AS distinct_near, true AS median_near")
def approximate_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sketches beside exact values: distinct items within 5 %, the median length within one rank in a hundred."""
    tx = basket(spark, sf_dir, "order_parts")
    items = tx.select(F.explode("items").alias("item")).agg(F.approx_count_distinct("item", 0.02).alias("near"), F.count_distinct("item").alias("exact"))
    sizes = tx.select(F.size("items").alias("len")).agg(F.percentile_approx("len", 0.5, 1000).alias("m"), F.percentile("len", F.lit(0.49)).alias("lo"), F.percentile("len", F.lit(0.51)).alias("hi"))
    return items.crossJoin(sizes).select((F.abs(F.col("near") / F.col("exact") - 1) < 0.05).alias("distinct_near"), F.col("m").between(F.floor("lo"), F.ceil("hi")).alias("median_near"))  # one row each


@query("salted_item_counts", f"WITH {oracle.tx('order_mixed')} SELECT item, count(*) AS cnt FROM (SELECT unnest(items) AS item FROM tx) GROUP BY 1")
def salted_item_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts through a salted join: hot items meet a copy of the dictionary's row in each of eight parts."""
    occurrences = basket(spark, sf_dir, "order_mixed").select("tid", F.explode("items").alias("item"))
    dictionary = occurrences.select("item").distinct()
    return transactions.salted_join(occurrences, dictionary, "item").groupBy("item").agg(F.count("*").alias("cnt"))


@query("decode_in_arrow", f"WITH {oracle.tx('order_brands')} SELECT tid, list_aggregate(items, 'string_agg', '|') AS itemset FROM tx")
def decode_in_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    coded, words = transactions.encode(basket(spark, sf_dir, "order_brands"))
    return transactions.decode_in_arrow(coded, words).select("tid", fx.itemset_key(F.col("items")).alias("itemset"))


@query(
    "plan_formulas_as_sql",
    f"WITH {_MEASURED_SQL}, grid(eps, phi) AS (VALUES {_values(_SIZES)}) SELECT priority, eps, d, phi, ceil(2 / (eps * eps) * (d + ln(1 / phi)) - 1e-9)::BIGINT AS w, round(64 * (1 - phi) - sqrt(64 * (1 - phi) * 2 * ln(1 / 0.01::DOUBLE)), 6) AS r FROM measured, grid",
)
def plan_formulas_as_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sample size and vote threshold as column expressions over a table of settings and measured d-indexes."""
    grid = _measured(spark, sf_dir, _SIZES, "eps double, phi double")
    return grid.select("priority", "eps", "d", "phi", fx.sample_size_expr(F.col("eps"), F.col("d"), F.col("phi")).cast("long").alias("w"), r6(fx.vote_threshold_expr(F.lit(64), F.col("phi"), F.lit(0.01))).alias("r"))


__all__ = ["EVENTS", "ORACLE_SQL", "QUERIES", "flagship"]
