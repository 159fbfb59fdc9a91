"""SQL twins of the registered queries, for DuckDB over the same tables."""

from __future__ import annotations

from collections.abc import Callable

#: Transactions (tid, items) as DuckDB queries, by view.
_LINES = "lineitem JOIN part ON l_partkey = p_partkey"
VIEW_SQL = {
    "order_types": f"SELECT l_orderkey AS tid, list_sort(list(DISTINCT p_type)) AS items FROM {_LINES} GROUP BY 1",
    "order_brands": f"SELECT l_orderkey AS tid, list_sort(list(DISTINCT p_brand)) AS items FROM {_LINES} GROUP BY 1",
    "order_names": f"SELECT l_orderkey AS tid, list_sort(list(DISTINCT p_name)) AS items FROM {_LINES} GROUP BY 1",
    "order_parts": "SELECT l_orderkey AS tid, list_sort(list(DISTINCT l_partkey::VARCHAR)) AS items FROM lineitem GROUP BY 1",
    "order_mixed": f"SELECT tid, list_sort(list(DISTINCT item)) AS items FROM (SELECT l_orderkey AS tid, unnest(['b:' || p_brand, 't:' || p_type, 'r:' || l_returnflag, 's:' || l_linestatus]) AS item FROM {_LINES}) GROUP BY 1",
    "line_attrs": "SELECT row_number() OVER () AS tid, list_sort(['rf:' || l_returnflag, 'ls:' || l_linestatus, 'disc:' || round(l_discount * 100)::INT, 'tax:' || round(l_tax * 100)::INT, 'qty:' || floor(l_quantity / 10)::INT, 'year:' || year(l_shipdate)]) AS items FROM lineitem",
    "customer_brands": f"SELECT o_custkey AS tid, list_sort(list(DISTINCT p_brand)) AS items FROM {_LINES} JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
    "user_day_events": "SELECT user_id * 1000 + date_diff('day', DATE '2024-01-01', ts::DATE) AS tid, list_sort(list(DISTINCT event_type)) AS items FROM events GROUP BY 1",
    "user_day_kinds": "SELECT user_id * 1000 + date_diff('day', DATE '2024-01-01', ts::DATE) AS tid, list_sort(list(DISTINCT event_type || ':' || (regexp_extract(props, '\"k\": *([0-9]+)', 1)::INT // 10))) AS items FROM events GROUP BY 1",
    "doc_head_words": "SELECT doc_id AS tid, list_sort(list_distinct(regexp_extract_all(lower(text), '[a-z]+')[1:12])) AS items FROM documents WHERE len(regexp_extract_all(lower(text), '[a-z]+')) > 0",
    "embedding_peaks": "SELECT vec_id AS tid, list_sort(list((pos - 1)::VARCHAR)) AS items FROM (SELECT vec_id, unnest(embedding) AS v, unnest(range(1, len(embedding) + 1)) AS pos FROM embeddings) WHERE v::DOUBLE > 0.1::DOUBLE GROUP BY 1",
    "page_tags": "SELECT page_id AS tid, list_sort(list_distinct(regexp_extract_all(html, '<([a-z0-9]+)', 1))) AS items FROM pages",
    "order_context": "SELECT o_orderkey AS tid, list_sort(['status:' || o_orderstatus, 'priority:' || o_orderpriority, 'segment:' || c_mktsegment, 'region:' || r_name]) AS items FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
}
VIEW_SQL["label_items"] = f"SELECT d.tid, list_sort(list_distinct(d.items || ['quality=' || quality, 'toxic=' || toxic])) AS items FROM ({VIEW_SQL['doc_head_words']}) d JOIN labels ON labels.doc_id = d.tid"


def tx(view: str) -> str:
    return f"tx AS ({VIEW_SQL[view]})"


def least(theta: float) -> str:
    return f"greatest(1, ceil({theta}::DOUBLE * (SELECT count(*) FROM tx) - 1e-9))::BIGINT"


def masks(view: str) -> str:
    """CTEs over bit masks of a small alphabet: item, txm (tid, mask), m (mask, c), want (w), name (w, itemset, len), fi (w, cnt)."""
    return f"""WITH {tx(view)},
item AS (SELECT item, row_number() OVER (ORDER BY item) - 1 AS pos FROM (SELECT DISTINCT unnest(items) AS item FROM tx)),
txm AS (SELECT tid, bit_or(1::BIGINT << pos::BIGINT) AS mask FROM (SELECT tid, unnest(items) AS item FROM tx) JOIN item USING (item) GROUP BY tid),
m AS (SELECT mask, count(*) AS c FROM txm GROUP BY mask),
want AS (SELECT unnest(range(1, (SELECT 1::BIGINT << count(*)::BIGINT FROM item))) AS w),
name AS (SELECT w, string_agg(item, '|' ORDER BY item) AS itemset, count(*) AS len FROM want JOIN item ON ((w >> pos::BIGINT) & 1) = 1 GROUP BY w),
fi AS (SELECT w, sum(c)::BIGINT AS cnt FROM want JOIN m ON (mask & w) = w GROUP BY w),
size AS (SELECT count(*)::DOUBLE AS n FROM tx)"""


def exact(view: str, theta: float) -> str:
    return f"{masks(view)} SELECT itemset, cnt, round(cnt / n, 6) AS freq FROM fi JOIN name USING (w), size WHERE cnt >= {least(theta)}"


def exact_levels(view: str, theta: float, longest: int) -> str:
    """Unrolled self-joins up to three items."""
    parts = [f"""WITH {tx(view)}, size AS (SELECT count(*)::DOUBLE AS n FROM tx),
occ AS (SELECT tid, unnest(items) AS item FROM tx),
f1 AS (SELECT item AS a, count(*) AS cnt FROM occ GROUP BY 1 HAVING count(*) >= {least(theta)}),
o1 AS (SELECT tid, item FROM occ JOIN f1 ON item = a)"""]
    selects = ["SELECT a AS itemset, cnt FROM f1"]
    if longest >= 2:
        parts.append(f"f2 AS (SELECT x.item AS a, y.item AS b, count(*) AS cnt FROM o1 x JOIN o1 y ON x.tid = y.tid AND x.item < y.item GROUP BY 1, 2 HAVING count(*) >= {least(theta)})")
        selects.append("SELECT a || '|' || b, cnt FROM f2")
    if longest >= 3:
        parts.append(f"""o2 AS (SELECT x.tid, f2.a, f2.b FROM f2 JOIN o1 x ON x.item = f2.a JOIN o1 y ON y.tid = x.tid AND y.item = f2.b),
f3 AS (SELECT o2.a, o2.b, z.item AS c, count(*) AS cnt FROM o2 JOIN o1 z ON z.tid = o2.tid AND z.item > o2.b GROUP BY 1, 2, 3 HAVING count(*) >= {least(theta)})""")
        selects.append("SELECT a || '|' || b || '|' || c, cnt FROM f3")
    return f"{', '.join(parts)} SELECT itemset, cnt, round(cnt / n, 6) AS freq FROM ({' UNION ALL '.join(selects)}), size"


def draws(plan, seed: int) -> str:
    """CTEs idx (mask, idx), drawn (s, mask, k): the hashed draws, merged by mask."""
    return f"""idx AS (SELECT mask, row_number() OVER (ORDER BY tid) - 1 AS idx FROM txm),
drawn AS (SELECT s, mask, count(*) AS k FROM (
  SELECT s, ('0x' || substr(md5('{seed}:' || s || ':' || j), 1, 15))::BIGINT % (SELECT count(*) FROM tx) AS idx FROM range({plan.n_samples}) a(s), range({plan.sample_rows}) b(j))
  JOIN idx USING (idx) GROUP BY 1, 2),
counted AS (SELECT s, w, sum(k)::BIGINT AS cnt FROM drawn JOIN want ON (mask & w) = w GROUP BY 1, 2)"""


def windowed(source: str, keys: str, value: str, plan) -> str:
    """Select keys, a, b, votes of the shortest interval over `value` of `source`."""
    return f"""SELECT {keys}, votes, a, b FROM (
  SELECT {keys}, votes, v AS a, b, row_number() OVER (PARTITION BY {keys} ORDER BY round(b - v, 9), v) AS pick FROM (
    SELECT {keys}, {value} AS v, count(*) OVER (PARTITION BY {keys}) AS votes, lead({value}, {plan.window_votes - 1}) OVER (PARTITION BY {keys} ORDER BY {value}) AS b FROM {source})
  WHERE votes >= {plan.min_votes} AND b IS NOT NULL) WHERE pick = 1"""


def voted(view: str, plan, threshold: float, seed: int = 1, tail: str = "") -> str:
    """The whole randomised pipeline; `out(w, freq_est, lo, hi, votes)` is its answer."""
    from votemine.plans.params import at_least

    w, half = float(plan.sample_rows), plan.eps / 2
    return f"""{masks(view)}, {draws(plan, seed)},
local AS (SELECT s, w, round(cnt / {w}::DOUBLE, 12) AS f FROM counted WHERE cnt >= {at_least(threshold, plan.sample_rows)}),
out AS (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({windowed('local', 'w', 'f', plan)}))
{tail or VOTED_TAIL}"""


VOTED_TAIL = "SELECT itemset, round(freq_est, 6) AS freq_est, round(lo, 6) AS lo, round(hi, 6) AS hi, votes::INT AS votes FROM out JOIN name USING (w)"


def topk(view: str, plan, k: int, seed: int = 1) -> str:
    w, half = float(plan.sample_rows), plan.eps / 2
    return f"""{masks(view)}, {draws(plan, seed)},
kth AS (SELECT s, min(cnt) AS c FROM (SELECT s, cnt, row_number() OVER (PARTITION BY s ORDER BY cnt DESC) AS r FROM counted) WHERE r <= {k} GROUP BY s),
local AS (SELECT s, w, round(cnt / {w}::DOUBLE, 12) AS f FROM counted JOIN kth USING (s) WHERE cnt >= greatest(1, ceil((c / {w}::DOUBLE - {half}::DOUBLE) * {w}::DOUBLE - 1e-9))),
out AS (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({windowed('local', 'w', 'f', plan)}))
{VOTED_TAIL}"""


def rules(view: str, plan, seed: int = 1, tail: str = "") -> str:
    from votemine.plans.params import at_least

    w, half = float(plan.sample_rows), plan.eps / 2
    gamma = (1 - plan.eta) / (1 + plan.eta) * plan.gamma
    return f"""{masks(view)}, {draws(plan, seed)},
good AS (SELECT s, w, cnt FROM counted WHERE cnt >= {at_least((1 - plan.eta) * plan.theta, plan.sample_rows)}),
local AS (SELECT z.s, a.w AS aw, z.w - a.w AS bw, round(z.cnt / {w}::DOUBLE, 12) AS f, round(z.cnt / a.cnt::DOUBLE, 12) AS c FROM good z JOIN good a ON z.s = a.s AND (z.w & a.w) = a.w AND a.w < z.w
  WHERE z.cnt / a.cnt::DOUBLE >= {gamma}::DOUBLE - 1e-12),
fs AS ({windowed('local', 'aw, bw', 'f', plan)}), cs AS ({windowed('local', 'aw, bw', 'c', plan)}),
out AS (SELECT aw, bw, (fs.a + fs.b) / 2 AS freq_est, fs.a - {half}::DOUBLE AS f_lo, fs.b + {half}::DOUBLE AS f_hi, (cs.a + cs.b) / 2 AS conf_est, cs.a - {half}::DOUBLE AS c_lo, cs.b + {half}::DOUBLE AS c_hi, fs.votes AS votes
  FROM fs JOIN cs USING (aw, bw))
{tail or RULES_TAIL}"""


RULES_TAIL = """SELECT x.itemset AS antecedent, y.itemset AS consequent, round(freq_est, 6) AS freq_est, round(f_lo, 6) AS f_lo, round(f_hi, 6) AS f_hi,
  round(conf_est, 6) AS conf_est, round(c_lo, 6) AS c_lo, round(c_hi, 6) AS c_hi, votes::INT AS votes FROM out JOIN name x ON x.w = aw JOIN name y ON y.w = bw"""


def exact_rules(view: str, theta: float, gamma: float) -> str:
    return f"""{masks(view)}, hit AS (SELECT w, cnt FROM fi WHERE cnt >= {least(theta)})
SELECT x.itemset AS antecedent, y.itemset AS consequent, round(z.cnt / n, 6) AS freq, round(z.cnt / a.cnt::DOUBLE, 6) AS conf
FROM hit z JOIN hit a ON (z.w & a.w) = a.w AND a.w < z.w JOIN name x ON x.w = a.w JOIN name y ON y.w = z.w - a.w, size WHERE z.cnt / a.cnt::DOUBLE >= {gamma}::DOUBLE - 1e-12"""


#: Itemsets of the SQL twins by size: more sizes than any view's frequent itemsets have (an empty level costs nothing).
SIZES = 14


def wide_masks(view: str) -> str:
    """CTEs over bit masks of an alphabet of up to 62 items: item, txm (tid, mask), m (rid, mask, c), one (rid, pos), size."""
    return f"""WITH {tx(view)},
item AS MATERIALIZED (SELECT item, row_number() OVER (ORDER BY item) - 1 AS pos FROM (SELECT DISTINCT unnest(items) AS item FROM tx)),
txm AS MATERIALIZED (SELECT tid, coalesce(bit_or(1::BIGINT << pos::BIGINT), 0) AS mask FROM (SELECT tid, unnest(items) AS item FROM tx) JOIN item USING (item) GROUP BY tid),
m AS MATERIALIZED (SELECT row_number() OVER () AS rid, mask, c FROM (SELECT mask, count(*) AS c FROM txm GROUP BY mask)),
one AS MATERIALIZED (SELECT rid, pos FROM m JOIN item ON ((mask >> pos::BIGINT) & 1) = 1),
size AS (SELECT count(*)::DOUBLE AS n FROM txm)"""


def level_counts(name: str, drawn: str, least: str) -> str:
    """CTEs that count itemsets size by size: {name}(s, w, cnt), all with `least` or more in a sample of `drawn(s, rid, k)`.

    Each size extends the occurrences of the itemsets that some sample holds often enough by a later item.
    """
    parts = [f"""{name}_o1 AS MATERIALIZED (SELECT rid, 1::BIGINT << pos::BIGINT AS w, pos AS last FROM one)"""]
    for i in range(1, SIZES + 1):
        parts.append(f"{name}_c{i} AS MATERIALIZED (SELECT s, w, sum(k)::BIGINT AS cnt FROM {name}_o{i} JOIN {drawn} USING (rid) GROUP BY s, w HAVING sum(k) >= {least})")
        if i < SIZES:
            parts.append(f"{name}_f{i} AS MATERIALIZED (SELECT rid, w, last FROM {name}_o{i} WHERE w IN (SELECT w FROM {name}_c{i}))")
            parts.append(f"{name}_o{i + 1} AS MATERIALIZED (SELECT a.rid, a.w | (1::BIGINT << b.pos::BIGINT) AS w, b.pos AS last FROM {name}_f{i} a JOIN one b ON a.rid = b.rid AND b.pos > a.last WHERE (1::BIGINT << b.pos::BIGINT) IN (SELECT w FROM {name}_c1))")
    every = " UNION ALL ".join(f"SELECT s, w, cnt FROM {name}_c{i}" for i in range(1, SIZES + 1))
    return f"{', '.join(parts)}, {name} AS MATERIALIZED ({every})"


def wide_least(theta: float) -> str:
    return f"greatest(1, ceil({theta}::DOUBLE * (SELECT n FROM size) - 1e-9))"


def wide_names(source: str) -> str:
    """CTE name(w, itemset, len) of the masks in `source`."""
    return f"name AS (SELECT w, string_agg(item, '|' ORDER BY item) AS itemset, count(*) AS len FROM (SELECT DISTINCT w FROM {source}) JOIN item ON ((w >> pos::BIGINT) & 1) = 1 GROUP BY w)"


#: The whole table as one sample.
WHOLE = "(SELECT 0 AS s, rid, c AS k FROM m)"


def wide_exact(view: str, theta: float) -> str:
    return f"{wide_masks(view)}, {level_counts('fi', WHOLE, wide_least(theta))}, {wide_names('fi')} SELECT itemset, cnt, round(cnt / n, 6) AS freq FROM fi JOIN name USING (w), size"


def wide_draws(plan, seed: int = 1) -> str:
    """CTE drawn(s, rid, k): the hashed draws of every sample, merged by mask."""
    return f"""place AS (SELECT mask, row_number() OVER (ORDER BY tid) - 1 AS idx FROM txm),
drawn AS MATERIALIZED (SELECT s, rid, count(*) AS k FROM (
  SELECT s, ('0x' || substr(md5('{seed}:' || s || ':' || j), 1, 15))::BIGINT % (SELECT n FROM size)::BIGINT AS idx FROM range({plan.n_samples}) a(s), range({plan.sample_rows}) b(j))
  JOIN place USING (idx) JOIN m USING (mask) GROUP BY 1, 2)"""


def wide_out(plan, theta: float, name: str = "out", local: str = "mined") -> str:
    """CTE out(w, freq_est, lo, hi, votes) from the local itemsets `mined(s, w, cnt)`, of which those of theta's lowered threshold count."""
    from votemine.plans.params import at_least

    w, half = float(plan.sample_rows), plan.eps / 2
    return f"""{name}_l AS (SELECT s, w, round(cnt / {w}::DOUBLE, 12) AS f FROM {local} WHERE cnt >= {at_least(theta - half, plan.sample_rows)}),
{name} AS MATERIALIZED (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({windowed(f'{name}_l', 'w', 'f', plan)}))"""


def wide_voted(view: str, plan, theta: float, seed: int = 1) -> str:
    from votemine.plans.params import at_least

    least = str(at_least(theta - plan.eps / 2, plan.sample_rows))
    return f"{wide_masks(view)}, {wide_draws(plan, seed)}, {level_counts('mined', 'drawn', least)}, {wide_out(plan, theta)}, {wide_names('out')} {VOTED_TAIL}"


def wide_accuracy(view: str, plan, thetas: tuple[float, ...], tail: Callable[[float], str], seed: int = 1) -> str:
    """One row a threshold from both_{i}(cnt, n, freq_est, lo, hi): answers of one mining at the least threshold beside the truth down to the band's end."""
    from votemine.plans.params import at_least

    low = min(thetas)
    least = str(at_least(low - plan.eps / 2, plan.sample_rows))
    parts = [wide_masks(view), wide_draws(plan, seed), level_counts("mined", "drawn", least), level_counts("fi", WHOLE, wide_least(low - plan.eps))]
    rows = []
    for i, theta in enumerate(thetas):
        parts.append(wide_out(plan, theta, f"out{i}"))
        parts.append(f"both_{i} AS (SELECT cnt, n, freq_est, lo, hi FROM fi FULL JOIN out{i} USING (w), size)")
        rows.append(tail(theta).format(source=f"both_{i}"))
    return f"{', '.join(parts)} {' UNION ALL '.join(rows)}"


def wide_recount(view: str, plan, theta: float, seed: int = 1) -> str:
    """As wide_voted, with the votes of every kept itemset in all samples."""
    from votemine.plans.params import at_least

    least, w, half = at_least(theta - plan.eps / 2, plan.sample_rows), float(plan.sample_rows), plan.eps / 2
    return f"""{wide_masks(view)}, {wide_draws(plan, seed)}, {level_counts('mined', 'drawn', str(least))},
kept AS MATERIALIZED (SELECT w FROM mined GROUP BY w HAVING count(*) >= {plan.min_votes}),
again AS (SELECT s, w, round(sum(k)::BIGINT / {w}::DOUBLE, 12) AS f FROM kept JOIN m ON (mask & w) = w JOIN drawn USING (rid) GROUP BY s, w),
out AS MATERIALIZED (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({windowed('again', 'w', 'f', plan)})), {wide_names('out')} {VOTED_TAIL}"""


def wide_topk(view: str, plan, k: int, low: float, seed: int = 1) -> str:
    """`low`: a frequency that no sample's lowered threshold falls under."""
    from votemine.plans.params import at_least

    w, half = float(plan.sample_rows), plan.eps / 2
    return f"""{wide_masks(view)}, {wide_draws(plan, seed)}, {level_counts('mined', 'drawn', str(at_least(low, plan.sample_rows)))},
kth AS (SELECT s, min(cnt) AS c FROM (SELECT s, cnt, row_number() OVER (PARTITION BY s ORDER BY cnt DESC) AS r FROM mined) WHERE r <= {k} GROUP BY s),
local AS (SELECT s, w, round(cnt / {w}::DOUBLE, 12) AS f FROM mined JOIN kth USING (s) WHERE cnt >= greatest(1, ceil((c / {w}::DOUBLE - {half}::DOUBLE) * {w}::DOUBLE - 1e-9))),
out AS MATERIALIZED (SELECT w, (a + b) / 2 AS freq_est, a - {half}::DOUBLE AS lo, b + {half}::DOUBLE AS hi, votes FROM ({windowed('local', 'w', 'f', plan)})), {wide_names('out')} {VOTED_TAIL}"""


def wide_rules(view: str, plan, seed: int = 1) -> str:
    from votemine.plans.params import at_least

    w, half = float(plan.sample_rows), plan.eps / 2
    gamma = (1 - plan.eta) / (1 + plan.eta) * plan.gamma
    return f"""{wide_masks(view)}, {wide_draws(plan, seed)}, {level_counts('good', 'drawn', str(at_least((1 - plan.eta) * plan.theta, plan.sample_rows)))},
local AS (SELECT z.s, a.w AS aw, z.w - a.w AS bw, round(z.cnt / {w}::DOUBLE, 12) AS f, round(z.cnt / a.cnt::DOUBLE, 12) AS c FROM good z JOIN good a ON z.s = a.s AND (z.w & a.w) = a.w AND a.w < z.w
  WHERE z.cnt / a.cnt::DOUBLE >= {gamma}::DOUBLE - 1e-12),
fs AS ({windowed('local', 'aw, bw', 'f', plan)}), cs AS ({windowed('local', 'aw, bw', 'c', plan)}),
out AS MATERIALIZED (SELECT aw, bw, (fs.a + fs.b) / 2 AS freq_est, fs.a - {half}::DOUBLE AS f_lo, fs.b + {half}::DOUBLE AS f_hi, (cs.a + cs.b) / 2 AS conf_est, cs.a - {half}::DOUBLE AS c_lo, cs.b + {half}::DOUBLE AS c_hi, fs.votes AS votes
  FROM fs JOIN cs USING (aw, bw)), {wide_names('(SELECT aw AS w FROM out UNION ALL SELECT bw FROM out)')}
{RULES_TAIL}"""
