"""Queries of the engine's operators, each with an equivalent in SQL where there is one."""

from __future__ import annotations

import datetime as dt

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twotier.functions.columns import asof
from twotier.functions.hashing import hash_group, missing_group, stable_hash
from twotier.operators import dynamic_level as dyn
from twotier.operators import graph, initial, measures, ring, routing, simulators, static_level, swap
from twotier.operators.lookup import check_collocation, lookup, lookup_one
from twotier.operators.objectives import EdgeCut, Fanout
from twotier.sources import tables as T

G = 8
REGISTRY: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        REGISTRY[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def H(salt: str, key: str) -> str:
    return f"('0x' || substr(md5('{salt}:' || CAST({key} AS VARCHAR)), 1, 15))::BIGINT"


def balanced(keys: str, n: int = G) -> str:
    return f"SELECT key, CAST((row_number() OVER (ORDER BY {H('11', 'key')}, key) - 1) % {n} AS INTEGER) AS g FROM {keys}"


OP = "op AS MATERIALIZED (SELECT DISTINCT l_orderkey AS query, l_partkey AS record FROM lineitem)"
CP = "cp AS MATERIALIZED (SELECT DISTINCT o_custkey AS query, l_partkey AS record FROM orders JOIN lineitem ON l_orderkey = o_orderkey)"
UK = "uk AS MATERIALIZED (SELECT DISTINCT user_id AS query, CAST(props->>'$.k' AS BIGINT) AS record FROM events)"
DW = r"dw AS MATERIALIZED (SELECT DISTINCT query, record FROM (SELECT doc_id AS query, unnest(regexp_split_to_array(lower(text), '[^\p{L}]+')) AS record FROM documents) WHERE length(record) >= 2)"
DF = f"""{DW}, rare AS (SELECT record FROM dw GROUP BY record HAVING count(*) BETWEEN 2 AND 20),
df AS MATERIALIZED (SELECT a.query AS src, b.query AS dst, count(*) AS w FROM dw a JOIN dw b ON a.record = b.record AND a.query < b.query WHERE a.record IN (SELECT record FROM rare) GROUP BY ALL)"""
CF = f"{CP}, cf AS MATERIALIZED (SELECT a.query AS src, b.query AS dst, count(*) AS w FROM cp a JOIN cp b ON a.record = b.record AND a.query < b.query GROUP BY ALL HAVING count(*) >= 4)"
PARTS = "k AS (SELECT p_partkey AS key FROM part)"
CUSTS = "k AS (SELECT c_custkey AS key FROM customer)"
DOCS = "k AS (SELECT doc_id AS key FROM documents)"


def parts(spark, d):
    return T.load(spark, d, "part").select(F.col("p_partkey").alias("key"))


def customers(spark, d):
    return T.load(spark, d, "customer").select(F.col("c_custkey").alias("key"))


def docs(spark, d):
    return T.load(spark, d, "documents").select(F.col("doc_id").alias("key"))


# Graphs


for _k in (8, 40, 320):

    def _hash_fanout(spark: SparkSession, d: str, k: int = _k) -> DataFrame:
        kg = parts(spark, d).select("key", hash_group(F.col("key"), k).alias("group"))
        return measures.fanout(T.order_part(spark, d), kg).select(measures.r6(F.col("fanout")).alias("fanout"), "max_fanout", "queries")

    query(f"WITH {OP}, f AS (SELECT query, count(DISTINCT {H('7', 'record')} % {_k}) AS f FROM op GROUP BY query) SELECT round(avg(f), 6) AS fanout, max(f) AS max_fanout, count(*) AS queries FROM f", f"hash_placement_fanout_k{_k}")(_hash_fanout)


@query(f"WITH {OP} SELECT * FROM op")
def bipartite_order_part(spark, d):
    return graph.bipartite_from_log(T.load(spark, d, "lineitem"), "l_orderkey", "l_partkey")


@query(f"WITH {OP} SELECT op.query, op.record FROM op JOIN orders ON o_orderkey = query WHERE o_orderdate >= TIMESTAMP '1998-01-01'")
def bipartite_since(spark, d):
    return T.order_part(spark, d, since="1998-01-01")


@query("SELECT DISTINCT o_custkey % 25 AS query, p_partkey AS record FROM orders JOIN part ON o_custkey % 25 = p_size % 25")
def bipartite_by_rule(spark, d):
    """Kinds of customers as queries: the edges are no more than parts."""
    kinds = T.load(spark, d, "orders").select((F.col("o_custkey") % 25).alias("query"), (F.col("o_custkey") % 25).alias("kind")).distinct()
    rule = T.load(spark, d, "part").select((F.col("p_size") % 25).cast("long").alias("kind"), F.col("p_partkey").alias("record"))
    return graph.bipartite_from_rule(kinds, rule)


@query("SELECT DISTINCT o_orderkey AS query, p_partkey AS record FROM orders JOIN part ON o_orderkey % 25 = p_size % 25")
def bipartite_by_rule_whole(spark, d):
    """Every order as a query of its kind; the edges grow with orders times parts."""
    orders = T.load(spark, d, "orders").select(F.col("o_orderkey").alias("query"), (F.col("o_orderkey") % 25).alias("kind"))
    rule = T.load(spark, d, "part").select((F.col("p_size") % 25).cast("long").alias("kind"), F.col("p_partkey").alias("record"))
    return graph.bipartite_from_rule(orders, rule)


@query(f"WITH {CF} SELECT * FROM cf")
def friend_graph_customers(spark, d):
    return T.cust_friend(spark, d)


@query(f"WITH {DF} SELECT * FROM df")
def friend_graph_docs(spark, d):
    return T.doc_friend(spark, d)


@query(f"WITH {DF} SELECT src AS query, dst AS record FROM df UNION ALL SELECT dst, src FROM df")
def neighbour_queries_docs(spark, d):
    return graph.neighbour_queries(T.doc_friend(spark, d))


@query(f"WITH {OP} SELECT a.record AS src, b.record AS dst, count(*) AS w FROM op a JOIN op b ON a.query = b.query AND a.record < b.record GROUP BY ALL HAVING count(*) >= 1")
def co_access_parts(spark, d):
    return graph.co_access_graph(T.order_part(spark, d))


@query(f"WITH {OP}, s AS (SELECT query, list_sort(list(record)) AS r FROM op GROUP BY query) SELECT min(query) AS query, count(*) AS qw, CAST(len(r) AS INTEGER) AS n_records FROM s GROUP BY r")
def collapse_queries(spark, d):
    return graph.collapse_queries(T.order_part(spark, d)).select("query", "qw", F.size("records").alias("n_records"))


@query(f"WITH {OP} SELECT query, record FROM op WHERE {H('29', 'query')} / CAST(1152921504606846976 AS DOUBLE) < 0.25")
def sample_queries(spark, d):
    return graph.sample_queries(T.order_part(spark, d), 0.25)


@query(f"WITH {CF} SELECT cf.* FROM cf JOIN customer a ON a.c_custkey = src AND a.c_nationkey < 5 JOIN customer b ON b.c_custkey = dst AND b.c_nationkey < 5")
def friend_subgraph(spark, d):
    keys = T.load(spark, d, "customer").where("c_nationkey < 5").select(F.col("c_custkey").alias("key"))
    return graph.subgraph(T.cust_friend(spark, d), keys).select("src", "dst", "w")


# Static level


@query(f'WITH {CUSTS}, b AS ({balanced("k")}) SELECT key, g AS "group" FROM b')
def random_balanced_groups(spark, d):
    return initial.random_balanced(customers(spark, d), G)


@query(f"""WITH k AS (SELECT p_partkey AS key, CAST(p_size AS BIGINT) AS weight FROM part),
r AS (SELECT *, coalesce(sum(weight) OVER (ORDER BY {H('11', 'key')}, key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before, sum(weight) OVER () AS total FROM k)
SELECT key, CAST(least({G - 1}, before * {G} // total) AS INTEGER) AS "group" FROM r""")
def weighted_initial(spark, d):
    keys = T.load(spark, d, "part").select(F.col("p_partkey").alias("key"), F.col("p_size").cast("long").alias("weight"))
    return initial.weight_balanced(keys, G)


_PREV = f"p0 AS ({balanced('(SELECT key FROM k WHERE key % 10 < 8)')}), n0 AS (SELECT key FROM k WHERE key % 10 <> 3)"


@query(f"""WITH {CUSTS}, {_PREV}, kept AS (SELECT key, g FROM p0 WHERE key IN (SELECT key FROM n0)),
s AS (SELECT i AS g, (SELECT count(*) FROM kept WHERE g = i) AS size, (SELECT count(*) FROM n0) AS n FROM range({G}) t(i)),
l AS (SELECT g, greatest(0, n // {G} + CASE WHEN g < n % {G} THEN 1 ELSE 0 END - size) AS lack FROM s),
i AS (SELECT g, sum(lack) OVER (ORDER BY lack DESC, g) AS hi, lack FROM l),
f AS (SELECT key, row_number() OVER (ORDER BY {H('11', 'key')}, key) - 1 AS r FROM n0 WHERE key NOT IN (SELECT key FROM p0))
SELECT key, CAST(g AS INTEGER) AS "group" FROM kept UNION ALL SELECT key, CAST(g AS INTEGER) FROM f JOIN i ON r >= hi - lack AND r < hi""")
def warm_start(spark, d):
    k = customers(spark, d)
    return initial.warm_start(initial.random_balanced(k.where("key % 10 < 8"), G), k.where("key % 10 <> 3"), G)


def sql_edge_gains(assign: str, edges: str = "df") -> str:
    return f"""SELECT key, cur, best, gain FROM (
  SELECT t.v AS key, a.g AS cur, t.g AS best, t.w - coalesce(o.w, 0) AS gain, row_number() OVER (PARTITION BY t.v ORDER BY t.w DESC, t.g) AS r
  FROM (SELECT v, g, CAST(sum(w) AS BIGINT) AS w FROM (SELECT src AS v, dst AS u, w FROM {edges} UNION ALL SELECT dst, src, w FROM {edges}) x JOIN {assign} ON key = u GROUP BY v, g) t
  JOIN {assign} a ON a.key = t.v AND a.g <> t.g
  LEFT JOIN (SELECT v, g, CAST(sum(w) AS BIGINT) AS w FROM (SELECT src AS v, dst AS u, w FROM {edges} UNION ALL SELECT dst, src, w FROM {edges}) x JOIN {assign} ON key = u GROUP BY v, g) o ON o.v = t.v AND o.g = a.g) WHERE r = 1"""


def sql_fanout_gains(assign: str, edges: str = "op", p: float = 1) -> str:
    q = 1 - p
    gone = "CASE WHEN na.n = 1 THEN 1 ELSE 0 END - CASE WHEN nb.n IS NULL THEN 1 ELSE 0 END" if p == 1 else f"{p} * (power({q}, na.n - 1) - power({q}, coalesce(nb.n, 0)))"
    gain = f"CAST(sum({gone}) AS BIGINT)" if p == 1 else f"round(sum({gone}), 6)"
    rank = gain if p == 1 else f"round(sum({gone}), 9)"
    counts = f"(SELECT query, g, count(*) AS n FROM {edges} JOIN {assign} ON key = record GROUP BY query, g)"
    return f"""SELECT key, cur, best, gain FROM (
  SELECT e.record AS key, a.g AS cur, c.g AS best, {gain} AS gain, row_number() OVER (PARTITION BY e.record ORDER BY {rank} DESC, c.g) AS r
  FROM {edges} e JOIN {assign} a ON a.key = e.record
  JOIN (SELECT DISTINCT e2.record, t.g FROM {edges} e2 JOIN {counts} t ON t.query = e2.query) c ON c.record = e.record AND c.g <> a.g
  JOIN {counts} na ON na.query = e.query AND na.g = a.g LEFT JOIN {counts} nb ON nb.query = e.query AND nb.g = c.g
  GROUP BY e.record, a.g, c.g) WHERE r = 1"""


def sql_swap(prop: str) -> str:
    return f"""SELECT key, cur, best, gain FROM (SELECT *, row_number() OVER (PARTITION BY cur, best ORDER BY gain DESC, key) AS r,
  least(count(*) OVER (PARTITION BY cur, best), (SELECT count(*) FROM {prop} m WHERE m.cur = p.best AND m.best = p.cur)) AS quota FROM {prop} p) WHERE r <= quota"""


def sql_rounds(gains, n: int) -> str:
    out = ""
    for i in range(n):
        out += f", q{i} AS MATERIALIZED (SELECT * FROM ({gains(f'a{i}')}) WHERE gain >= 1), s{i} AS MATERIALIZED ({sql_swap(f'q{i}')}), a{i + 1} AS MATERIALIZED (SELECT a.key, coalesce(s.best, a.g) AS g FROM a{i} a LEFT JOIN s{i} s USING (key))"
    return out


@query(f"WITH {DF}, {DOCS}, a AS MATERIALIZED ({balanced('k')}) {sql_edge_gains('a')}")
def edgecut_gains(spark, d):
    return EdgeCut().gains(T.doc_friend(spark, d), initial.random_balanced(docs(spark, d), G))


@query(f"WITH {OP}, {PARTS}, a AS MATERIALIZED ({balanced('k')}) {sql_fanout_gains('a')}")
def fanout_gains(spark, d):
    return Fanout().gains(T.order_part(spark, d), initial.random_balanced(parts(spark, d), G))


@query(f"WITH {OP}, {PARTS}, a AS MATERIALIZED ({balanced('k')}) {sql_fanout_gains('a', p=0.5)}")
def smoothed_fanout_gains(spark, d):
    return Fanout(p=0.5).gains(T.order_part(spark, d), initial.random_balanced(parts(spark, d), G))


@query(f"""WITH {OP}, {PARTS}, a AS MATERIALIZED ({balanced('k')}), s AS (SELECT query, list_sort(list(record)) AS r FROM op GROUP BY query), c AS MATERIALIZED (SELECT min(query) AS query, CAST(count(*) AS BIGINT) AS qw, r FROM s GROUP BY r),
e AS MATERIALIZED (SELECT query, qw, unnest(r) AS record FROM c), n AS MATERIALIZED (SELECT query, g, count(*) AS n FROM e JOIN a ON key = record GROUP BY ALL)
SELECT key, cur, best, gain FROM (SELECT e.record AS key, a.g AS cur, t.g AS best, CAST(max(x.loss) + sum(e.qw) AS BIGINT) AS gain, row_number() OVER (PARTITION BY e.record ORDER BY sum(e.qw) DESC, t.g) AS r
  FROM e JOIN a ON a.key = e.record JOIN n t ON t.query = e.query AND t.g <> a.g
  JOIN (SELECT e.record, sum(CASE WHEN n.n = 1 THEN e.qw ELSE 0 END) - sum(e.qw) AS loss FROM e JOIN a ON a.key = e.record JOIN n ON n.query = e.query AND n.g = a.g GROUP BY e.record) x ON x.record = e.record
  GROUP BY e.record, a.g, t.g) WHERE r = 1""")
def weighted_fanout_gains(spark, d):
    merged = graph.collapse_queries(T.order_part(spark, d)).select("query", "qw", F.explode("records").alias("record"))
    return Fanout(weight="qw").gains(merged, initial.random_balanced(parts(spark, d), G))


def _proposals(spark, d):
    return T.saved(Fanout().gains(T.order_part(spark, d), initial.random_balanced(parts(spark, d), G)).where("gain >= 1"), "proposals")


_PROP = f"WITH {OP}, {PARTS}, a AS MATERIALIZED ({balanced('k')}), q AS MATERIALIZED (SELECT * FROM ({sql_fanout_gains('a')}) WHERE gain >= 1)"


@query(f"{_PROP} {sql_swap('q')}")
def swap_pairwise_once(spark, d):
    return swap.swap_pairwise(_proposals(spark, d))


@query(f"{_PROP} {sql_swap('q')}")
def swap_by_level_once(spark, d):
    return swap.swap_pairwise(_proposals(spark, d), by_level=True)


@query(f"""{_PROP}, w AS (SELECT q.*, CAST(p_size AS BIGINT) AS weight FROM q JOIN part ON p_partkey = key),
u AS (SELECT *, sum(weight) OVER (PARTITION BY cur, best ORDER BY gain DESC, key) AS upto, sum(weight) OVER (PARTITION BY cur, best) AS mass FROM w)
SELECT key, cur, best, gain FROM u WHERE upto <= least(mass, (SELECT sum(weight) FROM w m WHERE m.cur = u.best AND m.best = u.cur))""")
def swap_weighted_once(spark, d):
    sizes = T.load(spark, d, "part").select(F.col("p_partkey").alias("key"), F.col("p_size").cast("long").alias("weight"))
    return swap.swap_weighted(_proposals(spark, d).join(sizes, "key"))


@query(f"""{_PROP}, x AS MATERIALIZED ({sql_swap('q')}), z AS (SELECT g, count(*) AS size FROM a GROUP BY g), n AS (SELECT count(*) AS n FROM a),
y AS (SELECT *, row_number() OVER (PARTITION BY best ORDER BY gain DESC, key) AS r FROM q WHERE key NOT IN (SELECT key FROM x))
SELECT * FROM x UNION ALL SELECT key, cur, best, gain FROM y JOIN z ON z.g = best, n WHERE r <= CAST(floor(1.05 * n / {G}) AS BIGINT) - size""")
def swap_slack_once(spark, d):
    assign = initial.random_balanced(parts(spark, d), G)
    sizes = assign.groupBy("group").agg(F.count(F.lit(1)).alias("size"))
    return swap.swap_with_slack(_proposals(spark, d), sizes, int(1.05 * parts(spark, d).count() / G))


@query()
def swap_circulation_once(spark, d):
    return swap.swap_circulation(_proposals(spark, d))


@query(f"WITH {DF}, {DOCS}, a0 AS MATERIALIZED ({balanced('k')}){sql_rounds(sql_edge_gains, 3)} SELECT key, g AS \"group\" FROM a3")
def edgecut_3_iter(spark, d):
    return static_level.unrolled(T.saved(T.doc_friend(spark, d), "edges"), initial.random_balanced(docs(spark, d), G), EdgeCut(), 3)


@query(f"WITH {OP}, {PARTS}, a0 AS MATERIALIZED ({balanced('k')}){sql_rounds(sql_fanout_gains, 3)} SELECT key, g AS \"group\" FROM a3")
def fanout_3_iter(spark, d):
    return static_level.unrolled(T.saved(T.order_part(spark, d), "edges"), initial.random_balanced(parts(spark, d), G), Fanout(), 3)


def sql_fit(gains, n: int, score: str, participation: float = 0.5, least: str = "1", swap_of=sql_swap) -> str:
    """CTEs of ``n`` damped rounds from ``a0`` and, as ``best``, the first of the best assignments; ``score`` is a number of ``{a}``."""
    out = ""
    for i in range(n):
        out += f", q{i} AS MATERIALIZED (SELECT * FROM ({gains(f'a{i}')}) WHERE gain >= {least} AND {H(f'19:{i + 1}', 'key')} / CAST(1152921504606846976 AS DOUBLE) < {participation}), s{i} AS MATERIALIZED ({swap_of(f'q{i}', f'a{i}') if swap_of is not sql_swap else sql_swap(f'q{i}')}), a{i + 1} AS MATERIALIZED (SELECT a.key, coalesce(s.best, a.g) AS g FROM a{i} a LEFT JOIN s{i} s USING (key))"
    scores = " UNION ALL ".join(f"SELECT {i} AS i, ({score.format(a=f'a{i}')}) AS s" for i in range(n + 1))
    each = " UNION ALL ".join(f"SELECT key, g FROM a{i} WHERE (SELECT i FROM won) = {i}" for i in range(n + 1))
    return out + f", scores AS MATERIALIZED ({scores}), won AS (SELECT i FROM scores ORDER BY s DESC, i LIMIT 1), best AS MATERIALIZED ({each})"


SQL_LOCALITY = "SELECT round(sum(CASE WHEN x.g = y.g THEN w ELSE 0 END) / sum(w), 6) FROM df JOIN {a} x ON x.key = src JOIN {a} y ON y.key = dst"
SQL_FANOUT = "SELECT -avg(f) FROM (SELECT query, count(DISTINCT g) AS f FROM {edges} JOIN {{a}} ON key = record GROUP BY query)"


def sql_slack(q: str, a: str) -> str:
    swapped = sql_swap(q)
    return f"""WITH x AS ({swapped}), z AS (SELECT g, count(*) AS size FROM {a} GROUP BY g), y AS (SELECT *, row_number() OVER (PARTITION BY best ORDER BY gain DESC, key) AS r FROM {q} WHERE key NOT IN (SELECT key FROM x))
SELECT key, cur, best, gain FROM x UNION ALL SELECT key, cur, best, gain FROM y JOIN z ON z.g = best WHERE r <= CAST(floor(1.05 * (SELECT count(*) FROM {a}) / {G}) AS BIGINT) - size"""


@query(f"WITH {DF}, {DOCS}, a0 AS MATERIALIZED ({balanced('k')}){sql_fit(sql_edge_gains, 8, SQL_LOCALITY)} SELECT key, g AS \"group\" FROM best")
def static_level_docs(spark, d):
    config = static_level.StaticConfig(G, max_iter=8, participation=0.5, tolerance=None)
    return static_level.StaticLevel(EdgeCut(), config).fit(T.saved(T.doc_friend(spark, d), "edges"), docs(spark, d))


@query()
def static_update_docs(spark, d):
    edges = T.saved(T.doc_friend(spark, d), "edges")
    level = static_level.StaticLevel(EdgeCut(), static_level.StaticConfig(G, max_iter=5, participation=0.5))
    old = level.fit(graph.subgraph(edges, docs(spark, d).where("key % 20 <> 0")), docs(spark, d).where("key % 20 <> 0"))
    return static_level.StaticLevel(EdgeCut(), static_level.StaticConfig(G, max_iter=3, participation=0.5, max_moved_fraction=0.1)).update(old, edges, docs(spark, d))


@query(f"WITH {DF}, {DOCS}, a0 AS MATERIALIZED ({balanced('k')}){sql_fit(sql_edge_gains, 3, SQL_LOCALITY, swap_of=sql_slack)} SELECT key, g AS \"group\" FROM best")
def static_level_slack(spark, d):
    config = static_level.StaticConfig(G, max_iter=3, participation=0.5, epsilon=0.05, tolerance=None)
    return static_level.StaticLevel(EdgeCut(), config).fit(T.saved(T.doc_friend(spark, d), "edges"), docs(spark, d))


# Measures


@query(f"WITH {DF}, {DOCS}, a AS MATERIALIZED ({balanced('k')}) SELECT round(avg(CASE WHEN x.g = y.g THEN 1.0 ELSE 0.0 END), 6) AS locality, CAST(sum(CASE WHEN x.g <> y.g THEN w ELSE 0 END) AS BIGINT) AS cut FROM df JOIN a x ON x.key = src JOIN a y ON y.key = dst")
def edge_locality(spark, d):
    return measures.edge_locality(T.doc_friend(spark, d), initial.random_balanced(docs(spark, d), G))


@query(f"""WITH {DF}, {DOCS}, a AS MATERIALIZED ({balanced('k')}), s AS (SELECT src AS v, dst AS u FROM df UNION ALL SELECT dst, src FROM df),
p AS (SELECT v, avg(CASE WHEN x.g = y.g THEN 1.0 ELSE 0.0 END) AS share FROM s JOIN a x ON x.key = v JOIN a y ON y.key = u GROUP BY v)
SELECT round(avg(share), 6) AS mean_share, round(min(share), 6) AS min_share, round(avg(CASE WHEN share >= 0.5 THEN 1.0 ELSE 0.0 END), 6) AS half_or_more FROM p""")
def friend_share(spark, d):
    return measures.friend_share(T.doc_friend(spark, d), initial.random_balanced(docs(spark, d), G))


@query(f"WITH {CUSTS}, a AS ({balanced('k', 7)}), s AS (SELECT g, count(*) AS n FROM a GROUP BY g) SELECT round(max(n) / avg(n) - 1, 6) AS imbalance, max(n) AS largest, min(n) AS smallest, count(*) AS groups FROM s")
def group_imbalance(spark, d):
    return measures.group_imbalance(initial.random_balanced(customers(spark, d), 7))


@query(f"""WITH {CUSTS}, a AS ({balanced('(SELECT key FROM k WHERE key % 10 < 8)')}), b AS ({balanced('(SELECT key FROM k WHERE key % 10 <> 3)')}), j AS (SELECT a.g AS x, b.g AS y FROM a FULL JOIN b USING (key))
SELECT count(*) FILTER (x IS NOT NULL AND y IS NOT NULL) AS common, count(*) FILTER (x <> y) AS moved, count(*) FILTER (x IS NULL) AS added, count(*) FILTER (y IS NULL) AS removed, round(count(*) FILTER (x <> y) / count(*) FILTER (x IS NOT NULL AND y IS NOT NULL), 6) AS churn FROM j""")
def churn(spark, d):
    k = customers(spark, d)
    return measures.churn(initial.random_balanced(k.where("key % 10 < 8"), G), initial.random_balanced(k.where("key % 10 <> 3"), G))


@query(f"WITH {OP}, f AS (SELECT query, count(DISTINCT {H('7', 'record')} % 40) AS fanout FROM op GROUP BY query) SELECT fanout, count(*) AS queries FROM f GROUP BY fanout")
def fanout_histogram(spark, d):
    return measures.fanout_histogram(T.order_part(spark, d), parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group")))


@query(f"WITH {CP}, f AS (SELECT query, {H('7', 'record')} % 40 AS s, count(*) AS n FROM cp GROUP BY ALL), m AS (SELECT query, max(n) AS most FROM f GROUP BY query) SELECT round(avg(most), 6) AS mean_max_subrequest, max(most) AS max_subrequest FROM m")
def max_subrequest(spark, d):
    return measures.max_subrequest(T.cust_part(spark, d), parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group")))


@query(f"WITH {OP}, f AS (SELECT query, count(DISTINCT {H('7', 'record')} % 40) AS fanout FROM op GROUP BY query) SELECT fanout, count(*) AS queries, round(1 - power(0.99, fanout), 6) AS delay_probability FROM f GROUP BY fanout", "delay_probability")
def delay_probability(spark, d):
    return measures.delay_probability(T.order_part(spark, d), parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group")), 0.01)


@query("WITH c AS (SELECT value, count(*) AS n FROM events GROUP BY value), s AS (SELECT value, sum(n) OVER (ORDER BY value) / sum(n) OVER () AS f FROM c) SELECT value, round(f, 6) AS f1, round(power(f, 2), 6) AS fk FROM s")
def max_of_k_cdf(spark, d):
    return measures.max_of_k_cdf(T.latency_sample(spark, d), 2)


@query("""WITH p AS (SELECT max(value) AS slow FROM events GROUP BY event_id // 2 HAVING count(*) = 2), o AS (SELECT quantile_cont(value, 0.5) AS a, quantile_cont(value, sqrt(0.5)) AS b, avg(value) AS c FROM events)
SELECT round(any_value(a), 6) AS single_median, round(quantile_cont(slow, 0.5), 6) AS pair_median, round(any_value(b), 6) AS expected_median, round(any_value(c), 4) AS single_mean, round(avg(slow), 4) AS pair_mean FROM p, o""")
def two_call_cdf(spark, d):
    return measures.two_calls(T.latency_sample(spark, d))


# Lookup, ring, placement


_LOOK = f"""{CUSTS}, a AS ({balanced('(SELECT key FROM k WHERE key % 3 <> 0)', 40)}),
l AS (SELECT k.key, coalesce(a.g, CAST({H('13', 'k.key')} % 40 AS INTEGER)) AS g, a.g IS NOT NULL AS known FROM k LEFT JOIN a USING (key))"""


@query(f'WITH {_LOOK} SELECT key, g AS "group", CAST(g % 5 AS INTEGER) AS component, known FROM l')
def lookup_two_step(spark, d):
    gc = spark.range(40).select(F.col("id").cast("int").alias("group"), (F.col("id") % 5).cast("int").alias("component"))
    return lookup(customers(spark, d), initial.random_balanced(customers(spark, d).where("key % 3 <> 0"), 40), gc, 40)


@query(f'WITH {_LOOK} SELECT g AS "group", count(*) AS keys FROM l WHERE NOT known GROUP BY g')
def missing_keys(spark, d):
    gc = spark.range(40).select(F.col("id").cast("int").alias("group"), (F.col("id") % 5).cast("int").alias("component"))
    found = lookup(customers(spark, d), initial.random_balanced(customers(spark, d).where("key % 3 <> 0"), 40), gc, 40)
    return found.where("not known").groupBy("group").agg(F.count(F.lit(1)).alias("keys"))


def sql_ring(components: str, name: str = "arc", vnodes: int = 64, salt: str = "17") -> str:
    return f"""{name}_p AS MATERIALIZED (SELECT pos, min(component) AS component FROM (SELECT component, {H(salt, "component || '#' || i")} AS pos FROM (SELECT component, unnest(range(weight * {vnodes})) AS i FROM {components} WHERE weight > 0)) GROUP BY pos),
{name} AS MATERIALIZED (SELECT coalesce(lag(pos) OVER (ORDER BY pos), -1) + 1 AS lo, pos + 1 AS hi, component FROM {name}_p UNION ALL SELECT max(pos) + 1, 1152921504606846976, arg_min(component, pos) FROM {name}_p)"""


SUP = "sup AS (SELECT CAST(s_suppkey AS INTEGER) AS component, CAST(1 + floor(greatest(s_acctbal, 0) / 1000) AS BIGINT) AS weight FROM supplier)"
FIVE = "five AS (SELECT CAST(i AS INTEGER) AS component, 1 AS weight FROM range(5) t(i))"


@query(f"WITH {SUP}, {sql_ring('sup')} SELECT lo, hi, component FROM arc WHERE lo < hi")
def ring_arcs(spark, d):
    return ring.build_ring(T.supplier_components(spark, d))


@query(f"WITH {SUP}, {sql_ring('sup')} SELECT c_custkey AS key, component FROM customer JOIN arc ON {H('17', 'c_custkey')} >= lo AND {H('17', 'c_custkey')} < hi")
def ring_users(spark, d):
    return ring.ring_lookup(customers(spark, d), ring.build_ring(T.supplier_components(spark, d))).select("key", "component")


@query(f"WITH {SUP}, {sql_ring('sup')} SELECT c_custkey AS key, component FROM customer JOIN arc ON {H('17', 'c_custkey')} >= lo AND {H('17', 'c_custkey')} < hi")
def ring_users_searched(spark, d):
    return ring.ring_lookup_searched(customers(spark, d), ring.build_ring(T.supplier_components(spark, d))).select("key", "component")


@query(f'WITH {SUP}, {sql_ring("sup")} SELECT CAST(i AS INTEGER) AS "group", component FROM range(1000) t(i) JOIN arc ON {H("17", "i")} >= lo AND {H("17", "i")} < hi')
def ring_groups(spark, d):
    return dyn.random_placement(spark.range(1000).select(F.col("id").cast("int").alias("group")), T.supplier_components(spark, d))


@query(f"""WITH {FIVE}, six AS (SELECT component, CASE WHEN component = 3 THEN 2 ELSE 1 END AS weight FROM five), {sql_ring('five', 'r1')}, {sql_ring('six', 'r2')},
j AS (SELECT a.component AS x, b.component AS y FROM customer JOIN r1 a ON {H('17', 'c_custkey')} >= a.lo AND {H('17', 'c_custkey')} < a.hi JOIN r2 b ON {H('17', 'c_custkey')} >= b.lo AND {H('17', 'c_custkey')} < b.hi)
SELECT count(*) FILTER (x <> y) AS moved, count(*) FILTER (x <> y AND y <> 3) AS moved_elsewhere, count(*) AS users FROM j""")
def ring_reweight_churn(spark, d):
    a = ring.ring_lookup(customers(spark, d), ring.build_ring(T.components(spark, 5))).select("key", F.col("component").alias("x"))
    b = ring.ring_lookup(customers(spark, d), ring.build_ring(T.components(spark, 5, [1, 1, 1, 2, 1]))).select("key", F.col("component").alias("y"))
    return a.join(b, "key").agg(F.count_if(F.col("x") != F.col("y")).alias("moved"), F.count_if((F.col("x") != F.col("y")) & (F.col("y") != 3)).alias("moved_elsewhere"), F.count(F.lit(1)).alias("users"))


@query(f"""WITH {SUP}, s AS (SELECT i, component, weight / -ln(({H('17', "i || '@' || component")} + 1) / CAST(1152921504606846977 AS DOUBLE)) AS score FROM range(200) t(i), sup)
SELECT CAST(i AS INTEGER) AS "group", component FROM (SELECT *, row_number() OVER (PARTITION BY i ORDER BY score DESC, component) AS r FROM s) WHERE r = 1""")
def rendezvous(spark, d):
    return ring.rendezvous(spark.range(200).select(F.col("id").cast("int").alias("group")), T.supplier_components(spark, d), "group")


def _part_groups(spark, d, n=320):
    return initial.random_balanced(parts(spark, d), n)


_GL = f"{PARTS}, a AS MATERIALIZED ({balanced('k', 320)}), gl AS MATERIALIZED (SELECT g, sum(CAST(l_quantity AS DECIMAL(18,2))) AS load FROM lineitem JOIN a ON key = l_partkey GROUP BY g)"


def _part_load(spark, d):
    log = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_quantity")).alias("load"))
    return dyn.group_load(log, _part_groups(spark, d))


@query(f"""WITH {CUSTS}, a AS ({balanced('k', 20)}) SELECT g AS "group", CAST(ts AS DATE) AS day, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS load FROM events JOIN a ON key = user_id GROUP BY ALL""")
def group_load_daily(spark, d):
    log = T.load(spark, d, "events").select(F.col("user_id").alias("key"), F.to_date("ts").alias("day"), T.money(F.col("value")).alias("load"))
    return dyn.group_load(log, initial.random_balanced(customers(spark, d), 20), by=("day",)).withColumn("load", F.col("load").cast("double"))


@query(f"""WITH {_GL}, r AS (SELECT g, load, row_number() OVER (ORDER BY load DESC, g) - 1 AS i FROM gl)
SELECT g AS "group", CAST(load AS DOUBLE) AS load, CAST(CASE WHEN i // 40 % 2 = 0 THEN i % 40 ELSE 39 - i % 40 END AS INTEGER) AS component FROM r""")
def serpentine_placement(spark, d):
    return dyn.serpentine(_part_load(spark, d), 40).withColumn("load", F.col("load").cast("double"))


def sql_greedy(n: int, per: int, replicas: int) -> str:
    """A recursion over the groups, largest first; the state is the loads and the room of the components in the turned order of a replica."""
    ratio = f"list_transform(range(1, {n + 1}), lambda i: CASE WHEN room[i] > 0 THEN loads[i] + x.load ELSE CAST('Infinity' AS DOUBLE) END)"
    pick = f"list_position({ratio}, list_min({ratio}))"
    return f"""o AS MATERIALIZED (SELECT g, CAST(load AS DOUBLE) AS load, row_number() OVER (ORDER BY CAST(load AS DOUBLE) / (SELECT sum(CAST(load AS DOUBLE)) FROM gl) DESC, g) AS i FROM gl),
step AS (SELECT CAST(r AS INTEGER) AS replica, CAST(0 AS BIGINT) AS i, CAST(NULL AS INTEGER) AS g, CAST(NULL AS BIGINT) AS c, list_transform(range({n}), lambda z: CAST(0 AS DOUBLE)) AS loads, list_transform(range({n}), lambda z: {per}) AS room FROM range({replicas}) t(r)
  UNION ALL SELECT replica, i, g, c, list_transform(range(1, {n + 1}), lambda z: CASE WHEN z = c THEN loads[z] + load ELSE loads[z] END), list_transform(range(1, {n + 1}), lambda z: CASE WHEN z = c THEN room[z] - 1 ELSE room[z] END)
  FROM (SELECT replica, x.i AS i, x.g AS g, CAST({pick} AS BIGINT) AS c, loads, room, x.load AS load FROM step JOIN o x ON x.i = step.i + 1))
SELECT replica, CAST(g AS INTEGER) AS "group", CAST((c - 1 + replica) % {n} AS INTEGER) AS component FROM step WHERE i > 0"""


@query(f"WITH RECURSIVE {_GL}, {sql_greedy(40, 8, 3)}")
def greedy_placement(spark, d):
    return dyn.greedy(_part_load(spark, d), T.components(spark, 40), per_component=8, replicas=3)


@query()
def greedy_by_capacity(spark, d):
    log = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_quantity")).alias("load"))
    requests = dyn.group_load(log.withColumn("load", F.lit(1).cast("long")), _part_groups(spark, d)).withColumnRenamed("load", "requests")
    two = _part_load(spark, d).join(requests, "group")
    return dyn.greedy(two, T.supplier_components(spark, d), dims=("load", "requests"))


_WEIGHT = "CAST((SELECT floor(sum(load) / 40) FROM gl) AS BIGINT)"


@query(f"""WITH {_GL}, h AS (SELECT g % 40 AS component, sum(load) AS load, count(*) AS groups FROM gl GROUP BY 1), o AS (SELECT *, load / {_WEIGHT} AS ratio FROM h WHERE CAST(load AS DOUBLE) / {_WEIGHT} > 1.01)
SELECT CAST(component AS INTEGER) AS component, groups, CAST(load AS DOUBLE) AS load, round(CAST(load AS DOUBLE) / {_WEIGHT}, 6) AS ratio, CAST(rank() OVER (ORDER BY CAST(load AS DOUBLE) / {_WEIGHT} DESC) AS INTEGER) AS place FROM o""")
def rebalance_overloaded(spark, d):
    load, gc, comps = _modulo(spark, d)
    return dyn.overloaded(gc, load, comps, 0.01).withColumn("load", F.col("load").cast("double"))


def _modulo(spark, d):
    load = T.saved(_part_load(spark, d), "load")
    gc = load.select("group", (F.col("group") % 40).cast("int").alias("component"))
    total = int(load.agg(F.floor(F.sum("load") / 40)).first()[0])
    return load, gc, T.components(spark, 40, [total] * 40)


@query()
def rebalance_moves(spark, d):
    load, gc, comps = _modulo(spark, d)
    return dyn.rebalance(gc, load, comps, theta=0.01)


@query(f"""WITH {_GL}, c AS (SELECT i AS component, coalesce((SELECT sum(load) FROM gl WHERE g % 40 = i), 0) AS load FROM range(40) t(i))
SELECT round(max(CAST(load AS DOUBLE)) / avg(CAST(load AS DOUBLE)) - 1, 6) AS imbalance, round(stddev_pop(CAST(load AS DOUBLE)) / avg(CAST(load AS DOUBLE)), 6) AS relative_deviation FROM c""")
def component_imbalance(spark, d):
    held = _part_load(spark, d).groupBy((F.col("group") % 40).cast("int").alias("component")).agg(F.sum("load").alias("load"))
    return measures.component_imbalance(held, T.components(spark, 40))


_WEEKS = f"""{CUSTS}, wk AS MATERIALIZED (SELECT o_custkey AS key, date_trunc('week', o_orderdate) AS win, sum(CAST(o_totalprice AS DECIMAL(18,2))) AS load FROM orders GROUP BY ALL),
reg AS (SELECT CAST(r_regionkey AS INTEGER) AS component, CAST(1 + r_regionkey % 2 AS BIGINT) AS weight FROM region)"""


def _choice(n: int) -> str:
    out = []
    for s in ("17", "31", "37"):
        out.append(f"""SELECT {n} AS groups, avg(imb) AS imb FROM (SELECT win, max(r) / avg(r) - 1 AS imb FROM (SELECT w.win, reg.component, coalesce(CAST(x.load AS DOUBLE), 0) / weight AS r
  FROM (SELECT DISTINCT win FROM wk) w CROSS JOIN reg LEFT JOIN (SELECT win, component, sum(load) AS load FROM wk JOIN b{n} USING (key) JOIN arc{s} ON {H(s, 'g')} >= lo AND {H(s, 'g')} < hi GROUP BY ALL) x ON x.win = w.win AND x.component = reg.component) GROUP BY win)""")
    return " UNION ALL ".join(out)


_COUNTS = (5, 10, 20, 40, 80, 160)


@query("WITH " + _WEEKS + "".join(f", {sql_ring('reg', f'arc{s}', salt=s)}" for s in ("17", "31", "37")) + "".join(f", b{n} AS MATERIALIZED ({balanced('k', n)})" for n in _COUNTS)
    + ", e AS (" + " UNION ALL ".join(_choice(n) for n in _COUNTS) + "), m AS (SELECT groups, round(avg(imb), 6) AS imbalance FROM e GROUP BY groups) SELECT CAST(groups AS INTEGER) AS groups, imbalance, coalesce(groups = (SELECT min(groups) FROM m WHERE imbalance <= 0.5), false) AS chosen FROM m", "w3_group_count_choice")
def choose_group_count(spark, d):
    users = T.load(spark, d, "orders").groupBy(F.col("o_custkey").alias("key"), F.date_trunc("week", F.col("o_orderdate")).alias("window")).agg(F.sum(T.money(F.col("o_totalprice"))).alias("load"))
    regions = T.load(spark, d, "region").select(F.col("r_regionkey").cast("int").alias("component"), (1 + F.col("r_regionkey") % 2).cast("long").alias("weight"), F.lit(True).alias("online"))
    return dyn.choose_group_count(T.saved(users, "weeks"), regions, list(_COUNTS), 0.5, lambda n: T.saved(initial.random_balanced(customers(spark, d), n), "groups"))


# Routing


_VERS = "ver AS (SELECT u AS usr, CAST(v * 3 + u % 7 AS INTEGER) AS g, CAST(v AS INTEGER) AS version, TIMESTAMP '2024-01-01' + INTERVAL (7 * v) DAY AS valid_from FROM range(5) t(v), (SELECT DISTINCT user_id AS u FROM events WHERE user_id % 10 <> 9))"
_REQ = f"""{_VERS}, req AS MATERIALIZED (SELECT event_id AS request, ts, user_id AS usr, event_type, coalesce((SELECT g FROM ver WHERE ver.usr = user_id AND valid_from <= ts ORDER BY valid_from DESC LIMIT 1), CAST({H('13', 'user_id')} % 20 AS INTEGER)) AS newest FROM events),
sticky AS MATERIALIZED (SELECT *, first_value(newest) OVER w AS tag, first_value(ts) OVER w AS fetched, row_number() OVER w = 1 AS refresh FROM req WINDOW w AS (PARTITION BY usr, date_trunc('hour', ts) ORDER BY ts, request))"""


def requests(spark, d):
    ev = T.load(spark, d, "events").select(F.col("event_id").alias("request"), "ts", F.col("user_id").alias("user"), "event_type")
    users = ev.select("user").distinct().where("user % 10 <> 9")
    versions = users.join(spark.range(5).select(F.col("id").alias("v")), F.lit(True)).select(F.col("v").cast("int").alias("version"), F.expr("timestamp_ntz '2024-01-01 00:00:00' + make_dt_interval(cast(7 * v as int))").alias("valid_from"), F.col("user").alias("key"), (F.col("v") * 3 + F.col("user") % 7).cast("int").alias("group"))
    return routing.newest_group(ev, versions, 20)


@query(f"WITH {_REQ} SELECT request, tag, refresh FROM sticky")
def tag_first_of_hour(spark, d):
    return routing.sticky_by_hour(requests(spark, d)).select("request", "tag", "refresh")


@query(f"WITH {_REQ} SELECT count(*) AS tagged, count(*) FILTER (tag <> newest) AS stale, round(avg(CASE WHEN tag <> newest THEN 1.0 ELSE 0.0 END), 6) AS stale_share, max(date_sub('second', fetched, ts)) AS max_age, count(*) FILTER (refresh) AS refreshes FROM sticky")
def stale_share(spark, d):
    return routing.stale_share(routing.sticky_by_hour(requests(spark, d)))


@query(f"""WITH RECURSIVE {_REQ}, t AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY usr ORDER BY ts, request) AS i FROM req),
f AS (SELECT usr, i, ts, newest, newest AS tag, ts AS fetched, true AS refresh FROM t WHERE i = 1
  UNION ALL SELECT t.usr, t.i, t.ts, t.newest, CASE WHEN t.ts - f.fetched >= INTERVAL 1 HOUR THEN t.newest ELSE f.tag END, CASE WHEN t.ts - f.fetched >= INTERVAL 1 HOUR THEN t.ts ELSE f.fetched END, t.ts - f.fetched >= INTERVAL 1 HOUR FROM f JOIN t ON t.usr = f.usr AND t.i = f.i + 1)
SELECT count(*) AS tagged, count(*) FILTER (tag <> newest) AS stale, round(avg(CASE WHEN tag <> newest THEN 1.0 ELSE 0.0 END), 6) AS stale_share, max(date_sub('second', fetched, ts)) AS max_age, count(*) FILTER (refresh) AS refreshes FROM f""")
def stale_share_exact(spark, d):
    return routing.stale_share(routing.sticky_exact(requests(spark, d)))


@query("SELECT count(*) AS requests, count(*) FILTER (event_type <> 'error') AS tagged, round(count(*) FILTER (event_type <> 'error') / count(*), 6) AS coverage FROM events", "w13_tag_coverage")
def tag_coverage(spark, d):
    return routing.tag_coverage(routing.sticky_by_hour(requests(spark, d)).withColumn("tag", F.when(F.col("event_type") != "error", F.col("tag"))))


@query(f"WITH {FIVE}, {sql_ring('five')}, {_REQ} SELECT component, count(*) AS requests FROM sticky JOIN arc ON {H('17', "CASE WHEN event_type <> 'error' THEN tag ELSE request END")} >= lo AND {H('17', "CASE WHEN event_type <> 'error' THEN tag ELSE request END")} < hi GROUP BY component")
def route_requests(spark, d):
    tagged = routing.sticky_by_hour(requests(spark, d)).withColumn("tag", F.when(F.col("event_type") != "error", F.col("tag")))
    return routing.route(tagged, ring.build_ring(T.components(spark, 5))).groupBy("component").agg(F.count(F.lit(1)).alias("requests"))


@query(f"WITH {FIVE}, {sql_ring('five')} SELECT component, count(*) AS requests FROM events JOIN arc ON {H('17', 'event_id')} >= lo AND {H('17', 'event_id')} < hi GROUP BY component")
def route_anonymous(spark, d):
    ev = T.load(spark, d, "events").select(F.col("event_id").alias("request"))
    return routing.route_anonymous(ev, ring.build_ring(T.components(spark, 5))).groupBy("component").agg(F.count(F.lit(1)).alias("requests"))


# Caches


_TK = f"tk AS MATERIALIZED (SELECT CAST({H('7', 'user_id')} % 5 AS INTEGER) AS cluster, CAST(props->>'$.k' AS BIGINT) AS record, ts, event_id AS seq, CAST(length(props) AS BIGINT) AS bytes FROM events)"


def clustered(spark, d):
    return T.trace_k(spark, d).withColumn("cluster", hash_group(F.col("user"), 5))


@query(f"WITH {_TK}, m AS (SELECT *, row_number() OVER (PARTITION BY cluster, record ORDER BY ts, seq) = 1 AS miss FROM tk) SELECT cluster, count(*) AS accesses, count(*) FILTER (miss) AS misses, round(avg(CASE WHEN miss THEN 1.0 ELSE 0.0 END), 6) AS miss_rate FROM m GROUP BY cluster")
def miss_rate_infinite(spark, d):
    return simulators.miss_rates(simulators.miss_infinite(clustered(spark, d)), "cluster")


@query(f"WITH {_TK}, m AS (SELECT *, coalesce(date_diff('second', date_trunc('second', lag(ts) OVER (PARTITION BY cluster, record ORDER BY ts, seq)), date_trunc('second', ts)) > 86400, true) AS miss FROM tk) SELECT cluster, count(*) AS accesses, count(*) FILTER (miss) AS misses, round(avg(CASE WHEN miss THEN 1.0 ELSE 0.0 END), 6) AS miss_rate FROM m GROUP BY cluster")
def miss_rate_ttl(spark, d):
    return simulators.miss_rates(simulators.miss_ttl(clustered(spark, d), 86400), "cluster")


@query(f"""WITH {_TK}, t AS MATERIALIZED (SELECT *, {H('53', 'record')} % 4 AS shard, row_number() OVER (PARTITION BY cluster, {H('53', 'record')} % 4 ORDER BY ts, seq) AS i FROM tk), p AS MATERIALIZED (SELECT *, lag(i) OVER (PARTITION BY cluster, record ORDER BY i) AS prev FROM t),
m AS (SELECT p.cluster, p.i, p.prev IS NULL OR (SELECT count(DISTINCT b.record) FROM t b WHERE b.cluster = p.cluster AND b.shard = p.shard AND b.i > p.prev AND b.i < p.i) >= 10 AS miss FROM p)
SELECT cluster, count(*) AS accesses, count(*) FILTER (miss) AS misses, round(avg(CASE WHEN miss THEN 1.0 ELSE 0.0 END), 6) AS miss_rate FROM m GROUP BY cluster""")
def miss_rate_lru(spark, d):
    return simulators.miss_rates(simulators.miss_lru(clustered(spark, d), 10, shards=4), "cluster")


@query(f"WITH {_TK}, m AS (SELECT *, CAST(ts AS DATE) AS day, row_number() OVER (PARTITION BY cluster, record ORDER BY ts, seq) = 1 AS miss FROM tk) SELECT cluster, day, count(*) AS accesses, count(*) FILTER (miss) AS misses FROM m GROUP BY ROLLUP (cluster, day)")
def miss_rate_rollup(spark, d):
    rows = simulators.miss_infinite(clustered(spark, d)).withColumn("day", F.to_date("ts"))
    return rows.rollup("cluster", "day").agg(F.count(F.lit(1)).alias("accesses"), F.count_if("miss").alias("misses"))


@query(f"WITH {_TK}, u AS (SELECT DISTINCT cluster, CAST(ts AS DATE) AS day, record, bytes FROM tk) SELECT cluster, day, count(DISTINCT record) AS records, CAST(sum(bytes) AS BIGINT) AS bytes FROM (SELECT cluster, day, record, max(bytes) AS bytes FROM u GROUP BY ALL) GROUP BY cluster, day")
def working_set_daily(spark, d):
    return simulators.working_set(clustered(spark, d))


@query(f"WITH {_TK}, s AS (SELECT record, count(DISTINCT cluster) AS n FROM tk GROUP BY record) SELECT round(avg(n), 6) AS mean_spread, max(n) AS max_spread, count(*) AS records FROM s")
def record_spread(spark, d):
    return measures.record_spread(clustered(spark, d))


def control_split(kg: DataFrame, test_groups: list[int], salt: str = "37") -> DataFrame:
    """``user, arm``: users of the test groups, and as many others, the first in the order of a hash."""
    test = kg.where(F.col("group").isin(test_groups)).select(F.col("key").alias("user"), F.lit("test").alias("arm"))
    others = kg.where(~F.col("group").isin(test_groups)).withColumn("h", stable_hash(F.col("key"), salt))
    from twotier.functions.columns import global_rank

    size = test.agg(F.count(F.lit(1)).alias("n"))
    control = global_rank(others, "h", "key").join(F.broadcast(size)).where("rank < n").select(F.col("key").alias("user"), F.lit("control").alias("arm"))
    return test.unionByName(control)


@query(f"""WITH {CUSTS}, a AS ({balanced('k', 20)}), t AS (SELECT key FROM a WHERE g IN (3, 11, 17)),
c AS (SELECT key FROM a WHERE g NOT IN (3, 11, 17) ORDER BY {H('37', 'key')}, key LIMIT (SELECT count(*) FROM t)) SELECT key AS "user", 'test' AS arm FROM t UNION ALL SELECT key, 'control' FROM c""")
def test_control_split(spark, d):
    return control_split(initial.random_balanced(customers(spark, d), 20), [3, 11, 17])


@query(f"""WITH {CF}, r AS (SELECT DISTINCT o_custkey AS usr, l_partkey AS record FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderdate >= TIMESTAMP '2000-01-01'),
p AS (SELECT a.usr AS src, b.usr AS dst, count(*) AS n FROM r a JOIN r b ON a.record = b.record AND a.usr < b.usr GROUP BY ALL), n AS (SELECT count(*) AS n FROM customer)
SELECT CAST(sum(p.n) AS BIGINT) AS coaccess_pairs, CAST(sum(CASE WHEN cf.src IS NOT NULL THEN p.n ELSE 0 END) AS BIGINT) AS friend_pairs, round(sum(CASE WHEN cf.src IS NOT NULL THEN p.n ELSE 0 END) / sum(p.n), 6) AS p_friend,
round(sum(CASE WHEN cf.src IS NOT NULL THEN p.n ELSE 0 END) / sum(p.n) / ((SELECT count(*) FROM cf) / (SELECT n * (n - 1) / 2 FROM n)), 6) AS lift FROM p LEFT JOIN cf USING (src, dst)""", "w1_coaccess_friend_prob")
def coaccess_friend_prob(spark, d):
    trace = T.trace_parts(spark, d).where("ts >= timestamp_ntz '2000-01-01 00:00:00'")
    return measures.friend_given_coaccess(trace, T.saved(T.cust_friend(spark, d), "edges"), customers(spark, d).count())  # edges are read twice


def flagship(spark: SparkSession, d: str) -> DataFrame:
    graph_ = T.saved(T.order_part(spark, d), "edges")
    before = T.saved(initial.random_balanced(parts(spark, d), G), "assign")
    after = static_level.unrolled(graph_, before, Fanout(), 3)
    gc = spark.range(G).select(F.col("id").cast("int").alias("group"), (F.col("id") % 4).cast("int").alias("component"))
    placed = lookup(parts(spark, d), after, gc, G).select("key", "group", "component")
    rows = [measures.fanout(graph_, kg, by).select(F.lit(name).alias("assignment"), measures.r6(F.col("fanout")).alias("fanout"), "max_fanout", "queries") for name, kg, by in (("random groups", before, None), ("optimised groups", after, None), ("optimised components", placed.select("key", "group"), gc))]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


# Lookups, loads and models by themselves


@query(f"WITH {_LOOK} SELECT g AS \"group\", CAST(g % 5 AS INTEGER) AS component FROM l WHERE key IN (3, 4, 5) ORDER BY key")
def point_lookup(spark, d):
    """Three keys looked up one by one, two of them in the table."""
    gc = T.saved(spark.range(40).select(F.col("id").cast("int").alias("group"), (F.col("id") % 5).cast("int").alias("component")), "placed")
    kg = T.saved(initial.random_balanced(customers(spark, d).where("key % 3 <> 0"), 40), "groups")
    rows = []
    for key in (3, 4, 5):
        found = kg.where(F.col("key") == key).select("group").first()
        group = found["group"] if found else spark.range(1).select(missing_group(F.lit(key), 40).alias("g")).first()["g"]
        rows.append((group, lookup_one(key, kg, gc, 40)))
    return spark.createDataFrame(rows, "group int, component int")


@query(f"WITH {CUSTS}, a AS ({balanced('k', 20)}) SELECT count(DISTINCT g) AS groups, true AS collocated FROM a")
def collocation(spark, d):
    """Objects of a group share a component, whatever the dynamic level does."""
    kg = T.saved(initial.random_balanced(customers(spark, d), 20), "groups")
    gc = T.saved(dyn.random_placement(kg.select("group").distinct(), T.components(spark, 5)), "placed")
    return kg.agg(F.count_distinct("group").alias("groups")).withColumn("collocated", F.lit(check_collocation(kg, gc)))


@query(f"""WITH {CUSTS}, a AS ({balanced('k', 20)}), h AS (SELECT g, date_trunc('week', ts) AS win, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS load FROM events JOIN a ON key = user_id GROUP BY ALL),
r AS (SELECT *, row_number() OVER (PARTITION BY g ORDER BY win DESC) - 1 AS age FROM h)
SELECT g AS "group", how, round(CASE how WHEN 'last' THEN sum(load) FILTER (age = 0) WHEN 'mean' THEN avg(load) FILTER (age < 4) ELSE sum(load * power(0.5, age)) FILTER (age < 4) / sum(power(0.5, age)) FILTER (age < 4) END, 6) AS load FROM r, (VALUES ('last'), ('mean'), ('decay')) t(how) GROUP BY g, how""")
def predicted_load(spark, d):
    log = T.load(spark, d, "events").select(F.col("user_id").alias("key"), F.date_trunc("week", "ts").alias("window"), T.money(F.col("value")).alias("load"))
    history = dyn.group_load(log, initial.random_balanced(customers(spark, d), 20), by=("window",)).withColumn("load", F.col("load").cast("double"))
    out = None
    for how in ("last", "mean", "decay"):
        one = dyn.predict_load(history, how).select("group", F.lit(how).alias("how"), measures.r6(F.col("load")).alias("load"))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"""WITH {_GL}, {FIVE}, six AS (SELECT component, CASE WHEN component = 3 THEN 2 ELSE 1 END AS weight FROM five), {sql_ring('five', 'r1')}, {sql_ring('six', 'r2')},
j AS (SELECT gl.load, a.component AS x, b.component AS y FROM gl JOIN r1 a ON {H('17', 'g')} >= a.lo AND {H('17', 'g')} < a.hi JOIN r2 b ON {H('17', 'g')} >= b.lo AND {H('17', 'g')} < b.hi)
SELECT count(*) FILTER (x <> y) AS moved_groups, round(avg(CASE WHEN x <> y THEN 1.0 ELSE 0.0 END), 6) AS moved_share, CAST(coalesce(sum(load) FILTER (x <> y), 0) AS DOUBLE) AS moved_load FROM j""")
def placement_churn(spark, d):
    """Groups and load that change component when one weight doubles."""
    load = T.saved(_part_load(spark, d), "load")
    old, new = (dyn.random_placement(load, T.components(spark, 5, w)) for w in ([1] * 5, [1, 1, 1, 2, 1]))
    return measures.placement_churn(old, new, load).withColumn("moved_load", F.col("moved_load").cast("double"))


@query(f"""WITH {_TK}, m AS (SELECT *, row_number() OVER (PARTITION BY cluster, record ORDER BY ts, seq) = 1 AS miss FROM tk), r AS (SELECT cluster, CAST(ts AS DATE) AS day, count(*) AS accesses, count(*) FILTER (miss) AS misses FROM m GROUP BY ALL)
SELECT cluster, day, accesses, misses, round(misses / accesses, 6) AS miss_rate, round(1 - ((accesses - misses) * 1.0 + misses * 5.0) / (accesses * 10.0), 6) AS idle FROM r""")
def modelled_idle_daily(spark, d):
    return simulators.modelled_idle(simulators.miss_rates(simulators.miss_infinite(clustered(spark, d)).withColumn("day", F.to_date("ts")), "cluster", "day"))


@query(f"WITH {CP}, c AS (SELECT query, {H('7', 'record')} % 40 AS s, count(*) AS n FROM cp GROUP BY ALL) SELECT count(*) AS calls, CAST(sum(n) AS BIGINT) AS records, round(count(*) * 1.0 + CAST(sum(n) AS DOUBLE) * 0.1, 6) AS cpu FROM c")
def modelled_cpu(spark, d):
    return simulators.modelled_cpu(T.cust_part(spark, d), parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group")))


_GRID = "[" + ", ".join(repr((i + 0.5) / 1000) for i in range(1000)) + "]"


def sql_latency(calls: str) -> str:
    """Latency of each query of ``calls(query, place, n)``, whose servers work in parallel on eight cores."""
    return f"""sample AS MATERIALIZED (SELECT quantile_cont(value, {_GRID}) AS q, avg(value) AS mean FROM events),
lat AS MATERIALIZED (SELECT query, count(*) AS fanout, max(q[CAST(floor({H('43', "query || '#' || place")} / CAST(1152921504606846976 AS DOUBLE) * 1000) AS INTEGER) + 1] / mean + ceil(n / 8.0) * 0.02) AS latency FROM {calls}, sample GROUP BY query)"""


_SUMMARY = "round(avg(latency), 6) AS mean_latency, round(quantile_cont(latency, 0.5), 6) AS median, round(quantile_cont(latency, 0.75), 6) AS p75, round(quantile_cont(latency, 0.99), 6) AS p99, round(avg(fanout), 6) AS fanout"


@query(f"WITH {CP}, c AS (SELECT query, {H('7', 'record')} % 40 AS place, count(*) AS n FROM cp GROUP BY ALL), {sql_latency('c')} SELECT {_SUMMARY} FROM lat")
def query_latency(spark, d):
    kg = parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group"))
    return simulators.latency_summary(simulators.query_latency(T.cust_part(spark, d), kg, T.latency_sample(spark, d)))


@query(f"""WITH {CP}, c AS (SELECT query, {H('7', 'record')} % 40 AS place, count(*) AS n FROM cp GROUP BY ALL), {sql_latency('c')}, b AS (SELECT floor(latency * 4) / 4 AS latency, count(*) AS n FROM lat GROUP BY 1)
SELECT latency, n AS queries, round(sum(n) OVER (ORDER BY latency) / sum(n) OVER (), 6) AS share FROM b""", "w9_latency_cdf")
def latency_cdf(spark, d):
    """The distribution of modelled latency in steps of a quarter of the mean call, hash placement on 40 servers."""
    kg = parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group"))
    return simulators.latency_cdf(simulators.query_latency(T.cust_part(spark, d), kg, T.latency_sample(spark, d)), 0.25)


@query("""WITH p AS (SELECT max(value) AS slow FROM events GROUP BY event_id // 2 HAVING count(*) = 2), g AS (SELECT i / 20.0 AS q FROM range(1, 20) t(i)), o AS (SELECT list_sort(list(value)) AS v, count(*) AS n FROM events), s AS (SELECT list_sort(list(slow)) AS v, count(*) AS n FROM p)
SELECT q AS quantile, round((SELECT quantile_cont(x, 1) FROM (SELECT v[CAST(greatest(1, ceil(q * n)) AS BIGINT)] AS x FROM s)), 6) AS observed, round((SELECT v[CAST(greatest(1, ceil(sqrt(q) * n)) AS BIGINT)] FROM o), 6) AS expected FROM g""", "w8_two_call_distribution")
def two_call_distribution(spark, d):
    """Quantiles of the slower of two calls as observed, and as two independent draws give them."""
    return measures.two_call_quantiles(T.latency_sample(spark, d), [i / 20 for i in range(1, 20)])


@query(f"""WITH {FIVE}, {sql_ring('five')}, {_REQ}, t AS (SELECT request, usr, CASE WHEN event_type <> 'error' THEN tag END AS tag FROM sticky), k AS (SELECT DISTINCT user_id AS u FROM events WHERE user_id % 10 <> 9),
r AS (SELECT t.*, arc.component, CASE WHEN tag IS NULL THEN 'random' ELSE 'tag' END AS served, CASE WHEN tag IS NULL THEN coalesce((SELECT CAST(u % 20 AS INTEGER) FROM k WHERE u = usr), CAST({H('13', 'usr')} % 20 AS INTEGER)) END AS issued FROM t JOIN arc ON {H('17', 'coalesce(tag, request)')} >= lo AND {H('17', 'coalesce(tag, request)')} < hi)
SELECT 'table' AS state, component, served, count(*) AS requests, count(issued) AS issued, CAST(coalesce(sum(issued), 0) AS BIGINT) AS sum_issued FROM r GROUP BY ALL UNION ALL SELECT 'outage', component, served, count(*), 0, 0 FROM r GROUP BY component, served""")
def tag_issue_and_outage(spark, d):
    """Requests without a tag are served at random and get one; while the table is out, tags still route and none is issued."""
    tagged = T.saved(routing.sticky_by_hour(requests(spark, d)).withColumn("tag", F.when(F.col("event_type") != "error", F.col("tag"))).select("request", "user", "tag"), "tagged")
    users = T.load(spark, d, "events").select(F.col("user_id").alias("key")).distinct().where("key % 10 <> 9").withColumn("group", (F.col("key") % 20).cast("int"))
    arcs = ring.build_ring(T.components(spark, 5))
    out = None
    for state, table in (("table", users), ("outage", None)):
        one = routing.issue_tags(tagged, table, arcs, 20).groupBy("component", "served").agg(F.count(F.lit(1)).alias("requests"), F.count("issued").alias("issued"), F.coalesce(F.sum("issued"), F.lit(0)).cast("long").alias("sum_issued")).withColumn("state", F.lit(state))
        out = one if out is None else out.unionByName(one)
    return out


_VK = f"vk AS MATERIALIZED (SELECT event_id AS seq, ts, user_id AS usr, CAST(props->>'$.k' AS BIGINT) AS record, CASE WHEN ts < TIMESTAMP '2024-01-16' THEN CAST({H('7', 'user_id')} % 5 AS INTEGER) ELSE CAST({H('8', 'user_id')} % 5 AS INTEGER) END AS cluster FROM events)"


@query(f"""WITH {_VK}, m AS (SELECT *, row_number() OVER (PARTITION BY cluster, record ORDER BY ts, seq) = 1 AS miss FROM vk), s AS (SELECT CAST(ts AS DATE) AS day, avg(CASE WHEN miss THEN 1.0 ELSE 0.0 END) AS rate FROM m WHERE ts >= TIMESTAMP '2024-01-11' AND ts < TIMESTAMP '2024-01-21' GROUP BY 1),
r AS (SELECT day, round(rate, 6) AS rate FROM s), j AS (SELECT day, rate, abs(rate - lag(rate) OVER (ORDER BY day)) AS jump FROM r)
SELECT round(avg(rate) FILTER (day < DATE '2024-01-16'), 6) AS before, round(avg(rate) FILTER (day >= DATE '2024-01-16'), 6) AS after, round(avg(rate) FILTER (day >= DATE '2024-01-16') - avg(rate) FILTER (day < DATE '2024-01-16'), 6) AS change,
  round(max(jump) FILTER (day = DATE '2024-01-16'), 6) AS jump_at_update, round(max(jump) FILTER (day <> DATE '2024-01-16'), 6) AS largest_usual_jump FROM j""")
def replay_with_update(spark, d):
    """A trace routed by the version of the table that was valid at each request (as of its time), and how smooth the update is."""
    trace = T.trace_k(spark, d)
    versions = [spark.sql(f"select timestamp_ntz '{at}' as ts").crossJoin(trace.select("user").distinct()).withColumn("cluster", hash_group(F.col("user"), 5, salt)) for at, salt in (("2024-01-01 00:00:00", "7"), ("2024-01-16 00:00:00", "8"))]
    routed = asof(trace, versions[0].unionByName(versions[1]), "ts", ["user"], ["cluster"])
    by_day = simulators.miss_rates(simulators.miss_infinite(routed).where("ts >= timestamp_ntz '2024-01-11 00:00:00' and ts < timestamp_ntz '2024-01-21 00:00:00'").withColumn("day", F.to_date("ts")), "day")
    return measures.step_change(by_day, "day", "miss_rate", dt.date(2024, 1, 16))


@query()
def rebalance_by_replica(spark, d):
    """Three replicas of a placement by load, each rebalanced by itself."""
    load = T.saved(_part_load(spark, d), "load")
    total = int(load.agg(F.floor(F.sum("load") / 40)).first()[0])
    gc = load.join(F.broadcast(spark.range(3).select(F.col("id").cast("int").alias("replica"))), F.lit(True)).select("replica", "group", ((F.col("group") + 7 * F.col("replica")) % 40).cast("int").alias("component"))
    return dyn.rebalance(gc, load, T.components(spark, 40, [total] * 40), theta=0.01)
