"""Operators around the methods: joins, windows, nested data, sampling, sources, sinks, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..catalog.sources import EntryDataSource, explicit, read_entries
from ..functions import sql as sqlfn
from ..session import load, shared_dir
from ..sinks import repository
from ..streaming import answers as stream
from .fixture_sql import graded


def _tmp(s, tag):
    return f"{shared_dir(s)}/{tag}-{uuid.uuid4().hex}"


def _recent(s, d):
    o = load(s, d, "orders")
    last = o.agg(F.max("o_orderdate").alias("last"))
    return o.join(last).filter(F.col("o_orderdate") >= F.add_months("last", -24)).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def _range_join(s, d):
    w = s.range(12).select(F.col("id").alias("m"), F.expr("timestamp_ntz'1998-01-01 00:00:00' + make_interval(0, CAST(id AS INT))").alias("lo")).withColumn("hi", F.col("lo") + F.expr("interval 1 month"))
    w = w.withColumn("cell", F.explode(F.sequence((F.datediff("lo", F.lit("1970-01-01")) / 32).cast("int"), (F.datediff("hi", F.lit("1970-01-01")) / 32).cast("int"))))
    l = load(s, d, "lineitem").select("l_orderkey", "l_shipdate").withColumn("cell", (F.datediff("l_shipdate", F.lit("1970-01-01")) / 32).cast("int"))
    return l.join(w, "cell").filter((F.col("l_shipdate") >= F.col("lo")) & (F.col("l_shipdate") < F.col("hi"))).groupBy("m").agg(F.count(F.lit(1)).alias("n"))


def _embedding(s, d):
    e = load(s, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    q = e.filter("vec_id % 100 = 0").select(F.col("vec_id").alias("q"), "label", F.col("e").alias("qe"))
    dot = F.aggregate(F.zip_with("e", "qe", lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x)
    norm = lambda c: F.sqrt(F.aggregate(c, F.lit(0.0), lambda a, x: a + x * x))
    j = q.join(e, "label").filter("q <> vec_id").withColumn("cos", F.round(dot / norm("e") / norm("qe"), 6))
    return j.withColumn("n", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("cos"), "vec_id"))).filter("n <= 3").select("q", "vec_id", "cos")


def _last_hour(s, d):
    e = load(s, d, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("t"), (F.col("event_type") != "error").cast("int").alias("ok"))
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3600, 0)
    return e.select("event_id", F.sum("ok").over(w).alias("ok_last_hour"))


def _sessions(s, d):
    e = load(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))


def _window(size, slide=None):
    def run(s, d):
        e = load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
        w = F.window("ts", size, slide) if slide else F.window("ts", size)
        x = e.groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n_total"), F.count_if(F.col("event_type") != "error").alias("n_success"))
        return x.select(F.unix_seconds("w.start").alias("start_s"), "n_total", "n_success")

    return run


def _lateral(s, d):
    load(s, d, "part").createOrReplaceTempView("fh_part")
    return s.sql("SELECT b.p_brand, t.p_name, t.n FROM (SELECT DISTINCT p_brand FROM fh_part) b, LATERAL (SELECT p_name, count(*) AS n FROM fh_part p WHERE p.p_brand = b.p_brand GROUP BY p_name ORDER BY n DESC, p_name LIMIT 3) t")


def _unpivot(s, d):
    g = load(s, d, "part").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n"), F.sum("p_size").alias("size"))
    return g.unpivot("p_brand", [F.col("n"), F.col("size")], "measure", "value")


def _sample(s, d):
    return load(s, d, "pages").filter(F.substring(F.md5(F.col("page_id").cast("string")), 1, 1).isin("0", "1", "2")).select("page_id")


def _dom(s, d):
    sqlfn.register(s, {"fh_pages": load(s, d, "pages")})
    return s.sql("SELECT tag, count(*) AS n FROM fh_pages, LATERAL dom_nodes(html) WHERE tag IN ('a', 'article', 'footer', 'li', 'nav') GROUP BY tag")


def _sql_functions(s, d):
    sqlfn.register(s)
    return s.sql("SELECT block_distance('type company', 'company type') AS moved, block_distance('house', 'hose') AS typo, porter_stem('companies') AS stem")


def _repository(s, d):
    path = _tmp(s, "repository")
    p = load(s, d, "pages").select("page_id", "url", F.regexp_extract("url", "^https?://([^/?#]+)", 1).alias("host"), (F.col("page_id") % 3).cast("int").alias("epoch"))
    repository.write(p, path)
    return repository.read(s, path).filter("epoch = 1").select("page_id", "url")


def _roundtrip(s, d):
    out = None
    src = load(s, d, "customer").select(F.lit("market segment").alias("label"), F.col("c_mktsegment").alias("value")).distinct()
    for fmt in ("csv", "json", "parquet"):
        path = _tmp(s, fmt)
        w = src.coalesce(1).write
        w.option("header", True).csv(path) if fmt == "csv" else getattr(w, fmt)(path)
        x = read_entries(s, path, fmt)
        out = x if out is None else out.unionByName(x)
    return out.groupBy("label", "value").agg(F.count(F.lit(1)).alias("n"))


def _html_files(s, d):
    path = _tmp(s, "html")
    load(s, d, "pages").select("html").write.option("maxRecordsPerFile", 1).text(path)  # a file a page
    return s.read.text(path, wholetext=True).select(F.length("value").alias("n")).filter("n > 0").agg(F.sum("n").alias("chars"))


def _value_source(s, d):
    s.dataSource.register(EntryDataSource)
    return s.read.format("value_source").option("entries", "status=F|O|P;flag=A|N").load()


#: Files of a stream and files read in one micro-batch.
FILES, PER_TRIGGER = 8, 10


def _stream(run, close: bool = False):
    """A query over a file stream of the events, finished and read from what it wrote; complete results from memory.

    close: an event of nobody a day after the last one, which closes every window, so that append mode gives all of them.
    """

    def go(s, d):
        path = _tmp(s, "events")
        src = load(s, d, "events")
        src.repartition(FILES).write.parquet(path)
        if close:
            end = src.agg((F.max("ts") + F.expr("interval 1 day")).alias("ts"))
            end.select(*[F.col("ts") if f.name == "ts" else F.lit(None).cast(f.dataType).alias(f.name) for f in src.schema]).write.mode("append").parquet(path)
        ans = stream.answers_of(stream.source(s, path, src.schema, PER_TRIGGER))
        df, mode = run(ans)
        out = df.writeStream.outputMode(mode).option("checkpointLocation", _tmp(s, "ckpt")).trigger(availableNow=True)
        if mode == "append":
            to = _tmp(s, "answers")
            out.format("parquet").option("path", to).start().awaitTermination()
            return s.read.schema(df.schema).parquet(to)
        name = f"fh_{uuid.uuid4().hex[:8]}"
        out.format("memory").queryName(name).start().awaitTermination()
        return s.table(name)

    return go


def _on_disk(run):
    """The query with its state in RocksDB, not in the heap."""

    def go(s, d):
        key = "spark.sql.streaming.stateStore.providerClass"
        before = s.conf.get(key)
        s.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        try:
            return run(s, d)
        finally:
            s.conf.set(key, before)

    return go


_hashes = _on_disk(_stream(lambda a: (stream.error_hashes(a, 5), "append")))


def _explicit(s, d):
    return explicit(s, (("Status", ("F", "O")), ("Flag", ("A",))))[1].select("set_id", "value_norm", "weight")


QUERIES = {
    "recent_orders": (_recent, "SELECT o_orderpriority, count(*) AS n FROM orders WHERE o_orderdate >= (SELECT CAST(max(o_orderdate) AS DATE) FROM orders) - INTERVAL 24 MONTH GROUP BY 1"),
    "shipdate_range_join": (_range_join, "SELECT CAST(m AS BIGINT) AS m, count(*) AS n FROM lineitem, range(12) t(m) WHERE l_shipdate >= TIMESTAMP '1998-01-01' + to_months(CAST(m AS INT)) AND l_shipdate < TIMESTAMP '1998-01-01' + to_months(CAST(m AS INT)) + INTERVAL 1 MONTH GROUP BY 1"),
    "props_json": (lambda s, d: load(s, d, "events").select("event_type", F.from_json("props", "k int")["k"].alias("k")).groupBy("event_type").agg(F.sum("k").alias("k_sum"), F.max("k").alias("k_max")), "SELECT event_type, sum(CAST(json_extract(props, '$.k') AS INT))::BIGINT AS k_sum, max(CAST(json_extract(props, '$.k') AS INT)) AS k_max FROM events GROUP BY 1"),
    "picks_json": (lambda s, d: load(s, d, "part").select("p_partkey", F.to_json(F.struct("p_brand", "p_type")).alias("j")), "SELECT p_partkey, '{\"p_brand\":\"' || p_brand || '\",\"p_type\":\"' || p_type || '\"}' AS j FROM part"),
    "answer_size_quantiles": (lambda s, d: load(s, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).agg(F.expr("percentile(n, 0.5)").alias("p50"), F.expr("percentile(n, 0.9)").alias("p90"), F.max("n").alias("most")), "WITH c AS (SELECT count(*) AS n FROM orders GROUP BY o_custkey) SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90, max(n) AS most FROM c"),
    "sample_forms": (_sample, "SELECT page_id FROM pages WHERE md5(CAST(page_id AS VARCHAR))[1:1] IN ('0', '1', '2')"),
    "embedding_neighbors": (_embedding, "WITH e AS (SELECT vec_id, label, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings), j AS (SELECT q.vec_id AS q, e.vec_id, round(list_dot_product(q.e, e.e) / sqrt(list_dot_product(q.e, q.e)) / sqrt(list_dot_product(e.e, e.e)), 6) AS cos FROM e q JOIN e ON q.label = e.label AND q.vec_id <> e.vec_id WHERE q.vec_id % 100 = 0) SELECT q, vec_id, cos FROM j QUALIFY row_number() OVER (PARTITION BY q ORDER BY cos DESC, vec_id) <= 3"),
    "success_last_hour": (_last_hour, "SELECT event_id, sum(CASE WHEN event_type <> 'error' THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW)::BIGINT AS ok_last_hour FROM events"),
    "session_events": (_sessions, "WITH x AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), y AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM x), z AS (SELECT user_id, k, count(*) AS n FROM y GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM z GROUP BY 1"),
    "tumbling_events": (_window("1 hour"), "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, count(*) AS n_total, count(*) FILTER (event_type <> 'error') AS n_success FROM events GROUP BY 1"),
    "sliding_events": (_window("1 hour", "15 minutes"), "SELECT CAST(floor(epoch(ts) / 900) AS BIGINT) * 900 - 900 * i AS start_s, count(*) AS n_total, count(*) FILTER (event_type <> 'error') AS n_success FROM events, range(4) t(i) GROUP BY 1"),
    "lateral_topk": (_lateral, "SELECT p_brand, p_name, count(*) AS n FROM part GROUP BY 1, 2 QUALIFY row_number() OVER (PARTITION BY p_brand ORDER BY n DESC, p_name) <= 3"),
    "scorer_unpivot": (_unpivot, "SELECT p_brand, 'n' AS measure, count(*) AS value FROM part GROUP BY 1 UNION ALL SELECT p_brand, 'size', sum(p_size)::BIGINT FROM part GROUP BY 1"),
    "dom_node_counts": (_dom, None),
    "sql_functions": (_sql_functions, "SELECT 0.125::DOUBLE AS moved, 0.2::DOUBLE AS typo, 'compani' AS stem"),
    "src_explicit": (_explicit, "SELECT * FROM (VALUES ('status', 'f', 1.0::DOUBLE), ('status', 'o', 1.0), ('flag', 'a', 1.0)) t(set_id, value_norm, weight)"),
    "src_explicit_roundtrip": (_roundtrip, "SELECT 'market segment' AS label, c_mktsegment AS value, 3::BIGINT AS n FROM customer GROUP BY 2"),
    "src_html_files": (_html_files, "SELECT sum(length(html) + 1)::BIGINT AS chars FROM pages WHERE html <> ''"),
    "src_value_source": (_value_source, "SELECT * FROM (VALUES ('status', 'F'), ('status', 'O'), ('status', 'P'), ('flag', 'A'), ('flag', 'N')) t(label, value)"),
    "sink_repository": (_repository, "SELECT page_id, url FROM pages WHERE page_id % 3 = 1"),
    "stream_error_hash": (lambda s, d: _hashes(s, d).select("seq", "by_hash"), "SELECT event_id AS seq, count(*) OVER (PARTITION BY user_id, event_type ORDER BY event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) > 5 AS by_hash FROM events"),
    "stream_tumbling": (lambda s, d: _stream(lambda a: (stream.efficiency(a), "complete"))(s, d).select(F.unix_seconds("start").alias("start_s"), "n_total", "n_success"), "SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS start_s, count(*) AS n_total, count(*) FILTER (event_type <> 'error') AS n_success FROM events GROUP BY 1"),
    "stream_sliding": (lambda s, d: _stream(lambda a: (stream.efficiency(a, "1 hour", "15 minutes"), "complete"))(s, d).select(F.unix_seconds("start").alias("start_s"), "n_total", "n_success"), "SELECT CAST(floor(epoch(ts) / 900) AS BIGINT) * 900 - 900 * i AS start_s, count(*) AS n_total, count(*) FILTER (event_type <> 'error') AS n_success FROM events, range(4) t(i) GROUP BY 1"),
    "stream_sessions": (lambda s, d: _on_disk(_stream(lambda a: (stream.sessions(a), "append"), close=True))(s, d).groupBy("form_id").agg(F.count(F.lit(1)).alias("sessions")), "WITH x AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events) SELECT user_id AS form_id, sum(new)::BIGINT AS sessions FROM x GROUP BY 1"),
    "stream_dedup": (lambda s, d: _on_disk(_stream(lambda a: (stream.dedup(a.unionByName(a)), "append")))(s, d).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("seq").alias("k")), "SELECT count(*) AS n, count(*) AS k FROM events"),
    "stream_static_join": (lambda s, d: _stream(lambda a: (stream.with_static(a, load(s, d, "customer").select(F.col("c_custkey").alias("form_id"), "c_mktsegment")), "append"))(s, d).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1"),
    "stream_stream_join": (lambda s, d: _on_disk(_stream(lambda a: (stream.matched(a.select("seq", F.col("received_at").alias("sent_at")), a), "append")))(s, d).agg(F.count(F.lit(1)).alias("n")), "SELECT count(*) AS n FROM events"),
}
