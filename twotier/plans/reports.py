"""Reports over loads, tables and requests that users of both levels ask for, each with its SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from twotier.functions.hashing import RING, hash_group, stable_hash
from twotier.operators import dynamic_level as dyn
from twotier.operators import initial, measures, simulators
from twotier.plans import queries as Q
from twotier.plans.queries import query
from twotier.sources import tables as T


@query(f"""WITH {Q._TK} SELECT cluster, CAST(ts AS DATE) AS day, count(*) AS accesses, CAST(sum(bytes) AS BIGINT) AS bytes FROM tk GROUP BY CUBE (cluster, CAST(ts AS DATE))""")
def load_cube(spark, d):
    """Accesses by cluster, by day, by both and over all."""
    return Q.clustered(spark, d).withColumn("day", F.to_date("ts")).cube("cluster", "day").agg(F.count(F.lit(1)).alias("accesses"), F.sum("bytes").alias("bytes"))


@query(f"""WITH {Q._TK}, e AS (SELECT tk.cluster, event_type, value FROM tk JOIN events ON event_id = seq) SELECT cluster, event_type, count(*) AS requests, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS load FROM e GROUP BY GROUPING SETS ((cluster, event_type), (cluster), ())""")
def load_grouping_sets(spark, d):
    """Load by cluster and kind of request, by cluster, and over all."""
    rows = T.load(spark, d, "events").select(hash_group(F.col("user_id"), 5).alias("cluster"), "event_type", T.money(F.col("value")).alias("value"))
    return rows.groupingSets([["cluster", "event_type"], ["cluster"], []], "cluster", "event_type").agg(F.count(F.lit(1)).alias("requests"), F.sum("value").cast("double").alias("load"))


@query(f"""WITH {Q.CP}, c AS (SELECT query, {Q.H('7', 'record')} % 40 AS place, count(*) AS n FROM cp GROUP BY ALL), {Q.sql_latency('c')}, q AS (SELECT fanout, latency, ntile(4) OVER w AS quarter, percent_rank() OVER w AS rank FROM lat WINDOW w AS (PARTITION BY fanout ORDER BY latency, query))
SELECT fanout, quarter, count(*) AS queries, round(avg(latency), 6) AS mean_latency, round(max(rank), 6) AS last_rank FROM q GROUP BY ALL""")
def latency_quarters(spark, d):
    """The quarters of queries of equal fanout, from fastest to slowest."""
    kg = Q.parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group"))
    order = Window.partitionBy("fanout").orderBy("latency", "query")
    rows = simulators.query_latency(T.cust_part(spark, d), kg, T.latency_sample(spark, d)).withColumns({"quarter": F.ntile(4).over(order), "rank": F.percent_rank().over(order)})
    return rows.groupBy("fanout", "quarter").agg(F.count(F.lit(1)).alias("queries"), measures.r6(F.avg("latency")).alias("mean_latency"), measures.r6(F.max("rank")).alias("last_rank"))


@query(f"""WITH {Q.CUSTS}, a AS ({Q.balanced('k', 20)}), h AS (SELECT g, CAST(ts AS DATE) AS day, sum(CAST(value AS DECIMAL(18,2))) AS load FROM events JOIN a ON key = user_id GROUP BY ALL)
SELECT g AS "group", day, CAST(load AS DOUBLE) AS load, CAST(sum(load) OVER (PARTITION BY g ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS DOUBLE) AS week_load FROM h""")
def rolling_load(spark, d):
    """Load of every group by day, and over the week that ends with it."""
    log = T.load(spark, d, "events").select(F.col("user_id").alias("key"), F.to_date("ts").alias("day"), T.money(F.col("value")).alias("load"))
    daily = dyn.group_load(log, initial.random_balanced(Q.customers(spark, d), 20), by=("day",))
    week = Window.partitionBy("group").orderBy(F.unix_date("day")).rangeBetween(-6, 0)
    return daily.select("group", "day", F.col("load").cast("double").alias("load"), F.sum("load").over(week).cast("double").alias("week_load"))


def _two_versions(spark, d):
    k = Q.customers(spark, d)
    return initial.random_balanced(k.where("key % 10 < 8"), Q.G), initial.random_balanced(k.where("key % 10 <> 3"), Q.G)


_VERSIONS = f"{Q.CUSTS}, a AS ({Q.balanced('(SELECT key FROM k WHERE key % 10 < 8)')}), b AS ({Q.balanced('(SELECT key FROM k WHERE key % 10 <> 3)')})"


@query(f'WITH {_VERSIONS} SELECT key, g AS "group" FROM (SELECT * FROM a INTERSECT SELECT * FROM b)')
def unchanged_keys(spark, d):
    """Keys with the same group in two versions of the table."""
    old, new = _two_versions(spark, d)
    return old.intersect(new)


@query(f'WITH {_VERSIONS} SELECT key, g AS "group" FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a)')
def changed_keys(spark, d):
    """Rows that the new version adds or changes: what has to be sent to holders of the old one."""
    old, new = _two_versions(spark, d)
    return new.exceptAll(old)


@query(f"""WITH {Q._GL}, q AS (SELECT g, count(*) AS requests FROM lineitem JOIN a ON key = l_partkey GROUP BY g), c AS (SELECT g % 40 AS component, CAST(sum(load) AS DOUBLE) AS load, CAST(sum(requests) AS DOUBLE) AS requests FROM gl JOIN q USING (g) GROUP BY 1), m AS (SELECT avg(load) AS l, avg(requests) AS r FROM c)
SELECT CAST(component AS INTEGER) AS component, CASE WHEN load / l >= requests / r THEN 'load' ELSE 'requests' END AS worst, round(greatest(load / l, requests / r), 6) AS ratio FROM c, m""")
def worst_dimension(spark, d):
    """Loads and desired loads of a component as maps by dimension: the dimension furthest above its mean."""
    log = T.load(spark, d, "lineitem").select(F.col("l_partkey").alias("key"), T.money(F.col("l_quantity")).alias("load"), F.lit(1).alias("one"))
    groups = log.join(initial.random_balanced(Q.parts(spark, d), 320), "key").groupBy((F.col("group") % 40).cast("int").alias("component")).agg(F.sum("load").cast("double").alias("load"), F.sum("one").cast("double").alias("requests"))
    groups = T.saved(groups, "held")
    desired = groups.agg(F.create_map(F.lit("load"), F.avg("load"), F.lit("requests"), F.avg("requests")).alias("desired"))
    held = groups.select("component", F.map_from_arrays(F.array(F.lit("load"), F.lit("requests")), F.array("load", "requests")).alias("held"))
    ratios = held.join(F.broadcast(desired), F.lit(True)).select("component", F.map_zip_with("held", "desired", lambda _, a, b: a / b).alias("ratio"))
    top = F.array_max(F.transform(F.map_entries("ratio"), lambda e: F.struct(e["value"].alias("ratio"), (e["key"] == "load").alias("load"), e["key"].alias("name"))))
    return ratios.select("component", top["name"].alias("worst"), measures.r6(top["ratio"]).alias("ratio"))


@query(f"""WITH {Q._REQ}, f AS (SELECT usr, ts AS fetched, newest AS tag FROM sticky WHERE refresh) SELECT r.request, count(*) AS fetches, max(f.fetched) AS latest FROM req r JOIN f ON f.usr = r.usr AND r.ts >= f.fetched AND r.ts < f.fetched + INTERVAL 1 HOUR GROUP BY r.request""")
def fetches_within_the_hour(spark, d):
    """Each request with the tag fetches of its user in the hour before it: every one has one, as tags are refreshed hourly."""
    rows = T.saved(Q.requests(spark, d), "requests")
    fetched = Q.routing.sticky_by_hour(rows).where("refresh").select(F.col("user").alias("u"), F.col("ts").alias("fetched"))
    hour = F.expr("fetched + interval 1 hour")
    joined = rows.join(fetched, (F.col("user") == F.col("u")) & (F.col("ts") >= F.col("fetched")) & (F.col("ts") < hour))
    return joined.groupBy("request").agg(F.count(F.lit(1)).alias("fetches"), F.max("fetched").alias("latest"))


@query(f"WITH {Q.OP}, f AS (SELECT query, count(DISTINCT {Q.H('7', 'record')} % 40) AS f FROM op GROUP BY query) SELECT round(avg(f), 6) AS fanout, max(f) AS max_fanout, count(*) AS queries FROM f")
def fanout_hash_join(spark, d):
    """Fanout with the table as the built side of a shuffled hash join, where a task's share of it fits in memory and sorting both sides does not pay."""
    kg = Q.parts(spark, d).select("key", hash_group(F.col("key"), 40).alias("group"))
    return measures.fanout(T.order_part(spark, d), kg.hint("shuffle_hash")).select(measures.r6(F.col("fanout")).alias("fanout"), "max_fanout", "queries")


@query(f"WITH {Q.SUP}, p AS (SELECT component, unnest(range(weight * 64)) AS i FROM sup) SELECT component, i, {Q.H('17', "component || '#' || i")} AS pos FROM p")
def virtual_points_lateral(spark, d):
    """Points of the ring made by a table function that is joined laterally."""

    @udtf(returnType="i: bigint")
    class Points:
        def eval(self, weight: int):
            for i in range(weight * 64):
                yield (i,)

    spark.udtf.register("ring_points", Points)
    T.supplier_components(spark, d).createOrReplaceTempView("ring_components")
    rows = spark.sql("SELECT component, p.i FROM ring_components, LATERAL ring_points(weight) p")
    return rows.withColumn("pos", stable_hash(F.concat_ws("#", F.col("component").cast("string"), F.col("i").cast("string")), RING))


@query(f"""WITH {Q._TK}, h AS (SELECT cluster, record, CAST(count(*) AS DOUBLE) AS n FROM tk GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY n) AS i, count(*) OVER (PARTITION BY cluster) AS m, sum(n) OVER (PARTITION BY cluster) AS s FROM h)
SELECT cluster, round(2 * sum(i * n) / (max(m) * max(s)) - (max(m) + 1) / max(m), 6) AS gini FROM r GROUP BY cluster""")
def access_inequality(spark, d):
    """Gini coefficient of accesses over the records of each cluster, by a grouped aggregate function; a cluster's distinct records must fit in one task."""

    @pandas_udf("double")
    def gini(n: pd.Series) -> float:
        x = n.sort_values().to_numpy()
        return float(2 * (x * range(1, len(x) + 1)).sum() / (len(x) * x.sum()) - (len(x) + 1) / len(x))

    per = Q.clustered(spark, d).groupBy("cluster", "record").agg(F.count(F.lit(1)).cast("double").alias("n"))
    return per.groupBy("cluster").agg(measures.r6(gini("n")).alias("gini"))


@query()
def working_set_sketch(spark, d):
    """Distinct records by cluster and day by sketch beside the exact count; the error is bounded by the sketch, so there is no SQL to equal."""
    rows = Q.clustered(spark, d)
    exact = simulators.working_set(rows).select("cluster", "day", F.col("records").alias("exact"))
    return simulators.working_set_approx(rows).join(exact, ["cluster", "day"])
