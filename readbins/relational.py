"""The relational surface around labels and bins, each query with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from readbins import metrics, oracles, runtime
from readbins import workloads as W
from readbins.functions import runs, sequences
from readbins.plans import binning, bfs
from readbins.streaming import events as E
from readbins.streaming.incremental import BinStore

_HELD: dict[tuple[str, str], DataFrame] = {}


def doc_bins(spark: SparkSession, d: str) -> DataFrame:
    """(id, component) of documents that share eight words; computed once a session."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _HELD:
        grams = sequences.word_grams(W.t(spark, d, "documents", "doc_id", "text"))
        _HELD[key] = runtime.cut(binning.bin_kmers(grams).bins.withColumnRenamed("read_id", "id"), "doc-bins")
    return _HELD[key]


B = f"b as materialized (select read_id as id, component from ({oracles.bins(oracles.words8('documents', 'doc_id'))}))"
SIZES = f"with {B}, s as (select component, count(*) as size from b group by component)"


def docs(spark, d, *cols):
    return W.t(spark, d, "documents", *cols)


def joined(spark, d):
    return doc_bins(spark, d).join(docs(spark, d, "doc_id", "lang", "source", "n_chars"), F.col("id") == F.col("doc_id"))


def degree_at_least(spark, d):
    arcs = bfs.both_ways(W.order_part(46)(spark, d))
    return arcs.groupBy(F.col("s").alias("id")).agg(F.count(F.lit(1)).alias("degree")).filter("degree >= 3")


def interval_overlap(spark, d):
    """Pairs of reads of one document whose letters overlap by 31 or more: a range join within the document.

    A read meets only reads that start in its own or the next stretch of 128 letters."""
    r = W.mixed_reads(spark, d, with_start=True).withColumn("end", F.col("start") + F.length("seq")).withColumn("stretch", F.expr("start div 128"))
    a = r.select("origin", F.col("read_id").alias("a"), F.col("start").alias("sa"), F.col("end").alias("ea"), F.explode(F.array("stretch", F.col("stretch") + 1)).alias("stretch"))
    b = r.select("origin", F.col("read_id").alias("b"), F.col("start").alias("sb"), F.col("end").alias("eb"), "stretch")
    return a.join(b, ["origin", "stretch"]).filter((F.col("a") < F.col("b")) & (F.least("ea", "eb") - F.greatest("sa", "sb") >= 31)).select("a", "b")


def asof_order(spark, d):
    """Each purchase with the last earlier click of the same user: union and a running last, no range join."""
    e = W.t(spark, d, "events", "event_id", "ts", "user_id", "event_type")
    over = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    return e.withColumn("last_click", F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(over)).filter("event_type = 'purchase'").select("event_id", "last_click")


def gap_join(spark, d):
    e = W.t(spark, d, "events", "event_id", "ts", "user_id")
    return E.interval_join(e, e)


def top_reads(spark, d):
    over = Window.partitionBy("component").orderBy(F.desc("n_chars"), "doc_id")
    return joined(spark, d).withColumn("rank", F.row_number().over(over)).filter("rank <= 3").select("component", "doc_id", "rank")


def kmers_of(spark, d, lang):
    reads = W.mixed_reads(spark, d).join(docs(spark, d, "doc_id", "lang").filter(F.col("lang") == lang), F.col("origin") == F.col("doc_id"), "left_semi")
    return sequences.kmer_strings(reads, 12).select("kmer")


def kmer_sql(lang):
    return oracles.kmers(oracles.reads(oracles.SIZE, oracles.STEP, f"lang = '{lang}'"), 12)


def incremental(spark, d):
    """Bins after two batches, one of them delivered twice."""
    store = BinStore(spark, runtime.scratch_path(spark, "bin-store"))
    reads = W.mixed_reads(spark, d)
    for batch in (0, 1, 0):
        store.add(reads.filter(F.pmod("origin", F.lit(2)) == batch), batch)
    return store.bins()


def recursive_reach(spark, d):
    """Everything reachable from one region, by the SQL dialect's own recursion."""
    bfs.both_ways(W.geo(spark, d)[1]).createOrReplaceTempView("geo_arcs")
    return spark.sql("with recursive f(id, level) as (select cast(3 as bigint), 0 union all select g.t, f.level + 1 from f join geo_arcs g on g.s = f.id where f.level < 3) select id, min(level) as level from f group by id")


def cubes(kind):
    def query(spark, d):
        j = joined(spark, d)
        g = j.cube("lang", "source") if kind == "cube" else j.rollup("lang", "source")
        return g.agg(F.countDistinct("component").alias("bins"), F.count(F.lit(1)).alias("docs"))

    return query


def sets(spark, d):
    joined(spark, d).createOrReplaceTempView("bins_docs")
    return spark.sql("select lang, source, count(*) as docs from bins_docs group by grouping sets ((lang), (source), ())")


def ranks(spark, d):
    """Row number, rank and dense rank of bins by size, without one task for all: numbers come from range partitions and the
    rows before each of them, ranks from the sizes, of which there are few."""
    s = metrics.component_sizes(doc_bins(spark, d)).filter("size > 1")
    order = [F.desc("size"), F.asc("component")]
    dealt = runtime.cut(s.repartitionByRange(*order).withColumn("task", F.spark_partition_id()), "ranks")
    before = dealt.groupBy("task").agg(F.count(F.lit(1)).alias("rows")).withColumn("before", F.coalesce(F.sum("rows").over(Window.orderBy("task").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    numbered = dealt.join(before.select("task", "before"), "task").withColumn("number", (F.row_number().over(Window.partitionBy("task").orderBy(*order)) + F.col("before")).cast("int"))
    sizes = dealt.groupBy("size").agg(F.count(F.lit(1)).alias("bins"))
    larger = Window.orderBy(F.desc("size"))
    sizes = sizes.select("size", (F.coalesce(F.sum("bins").over(larger.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) + 1).cast("int").alias("rank"), F.row_number().over(larger).alias("dense"))
    return numbered.join(sizes, "size").select("component", "size", "number", "rank", "dense")


def approx_kmers(spark, d):
    """The exact number of k-mers, and whether the sketch is within 5 percent of it."""
    held = runs.distinct_kmers(W.mixed_reads(spark, d), 31).agg(F.count("kmer").alias("kmers"), F.approx_count_distinct("kmer", 0.02).alias("guess"))
    return held.select("kmers", (F.abs(F.col("guess") - F.col("kmers")) <= 0.05 * F.col("kmers")).alias("within_5_percent"))


def hourly(spark, d):
    e = W.t(spark, d, "events", "event_id", "ts", "user_id")
    s = F.unix_seconds(F.col("ts").cast("timestamp"))
    over = Window.partitionBy("user_id").orderBy("s").rangeBetween(-3600, 0)
    return e.withColumn("s", s).select("event_id", F.count(F.lit(1)).over(over).alias("hour_events"))


def share(spark, d):
    over = Window.partitionBy("component").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, 0)
    return joined(spark, d).select("doc_id", "component", F.sum("n_chars").over(over).alias("running_chars"))


def scalars(spark, d):
    x = docs(spark, d, "doc_id", "text", "n_chars")
    words = F.split(F.lower("text"), " ")
    return x.select(
        "doc_id", F.md5("text").alias("digest"), F.reverse(F.substring("text", 1, 8)).alias("back"), F.pmod("doc_id", F.lit(7)).alias("part"), F.greatest(F.col("n_chars"), F.lit(500)).alias("most"), F.least(F.col("n_chars"), F.lit(500)).alias("least"),
        F.shiftleft("doc_id", 2).alias("four"), F.size(words).cast("long").alias("words"), F.array_join(F.slice(words, 1, 2), "-").alias("two"), F.array_max(F.transform(words, F.length)).cast("long").alias("longest"), F.aggregate(words, F.lit(0), lambda a, w: a + F.length(w)).cast("long").alias("letters"),
        F.when(F.col("n_chars") > 2000, "long").otherwise("short").alias("kind"),
    )


def dates(spark, d):
    o = W.t(spark, d, "orders", "o_orderkey", "o_orderdate")
    return o.select("o_orderkey", F.year("o_orderdate").cast("long").alias("year"), F.datediff(F.col("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.date_format(F.date_trunc("month", F.col("o_orderdate")), "yyyy-MM").alias("month"))


def json_props(spark, d):
    e = W.t(spark, d, "events", "event_id", "props")
    return e.select(F.get_json_object("props", "$.k").cast("long").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("events"))


def maps(spark, d):
    j = joined(spark, d).groupBy("component", "lang").agg(F.count(F.lit(1)).alias("n")).groupBy("component").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m"))
    return j.select("component", F.size(F.map_filter("m", lambda k, v: v > 1)).cast("long").alias("repeated_langs"))


DOC = f"with {B}, j as (select b.component, d.* from b join documents d on d.doc_id = b.id)"
EDGES6 = "select o_orderkey * 2 as src, o_custkey * 2 + 1 as dst from orders"

TABLE: dict[str, tuple] = {
    "filter_reads_by_length": (lambda s, d: W.mixed_reads(s, d).filter(F.length("seq") < 76).select("read_id"), f"select read_id from ({oracles.MIXED}) where length(seq) < 76"),
    "drop_low_quality": (lambda s, d: docs(s, d, "doc_id").join(W.t(s, d, "labels").filter("quality = 0").select("doc_id"), "doc_id", "left_anti"), "select doc_id from documents where doc_id not in (select doc_id from labels where quality = 0)"),
    "degree_at_least": (degree_at_least, f"with e as ({oracles.order_part(46)}) select id, count(*) as degree from (select a as id from e union all select b from e) group by id having count(*) >= 3"),
    "kmer_alphabet_filter": (lambda s, d: runs.short_counts(docs(s, d, "text").select(F.upper("text").alias("seq")), 4), "select kmer, count(*) as n from (select substr(u, i, 4) as kmer from (select upper(text) as u, unnest(range(1, length(text) - 2)) as i from documents)) where regexp_full_match(kmer, '[ACGT]{4}') group by kmer"),
    "label_edges": (lambda s, d: W.order_customer(s, d).join(W.QUERIES["cc_order_customer"](s, d), F.col("src") == F.col("id")).select("src", "dst", "component"), "select o_orderkey * 2 as src, o_custkey * 2 + 1 as dst, least(min(o_orderkey * 2) over (partition by o_custkey), o_custkey * 2 + 1) as component from orders"),
    "docs_with_labels": (lambda s, d: docs(s, d, "doc_id").join(W.t(s, d, "labels", "doc_id", "quality"), "doc_id", "left"), "select doc_id, quality from documents left join labels using (doc_id)"),
    "docs_touching_benchmark": (lambda s, d: (g := sequences.word_grams(docs(s, d, "doc_id", "text"))).join(sequences.word_grams(W.t(s, d, "benchmark", "item_id", "text"), "item_id").select("kmer"), "kmer", "left_semi").select(F.col("read_id").alias("doc_id")).distinct(), f"select distinct read_id as doc_id from ({oracles.words8('documents', 'doc_id')}) where kmer in (select kmer from ({oracles.words8('benchmark', 'item_id')}))"),
    "isolated_vertices": (lambda s, d: W.t(s, d, "customer", "c_custkey").join(W.t(s, d, "orders", "o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_anti"), "select c_custkey from customer where c_custkey not in (select o_custkey from orders)"),
    "geo_names": (lambda s, d: W.t(s, d, "customer", "c_custkey", "c_nationkey").join(F.broadcast(W.t(s, d, "nation", "n_nationkey", "n_name", "n_regionkey")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(W.t(s, d, "region", "r_regionkey", "r_name")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("customers")), "select r_name, n_name, count(*) as customers from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by all"),
    "label_join_smj": (lambda s, d: joined(s, d).hint("merge").groupBy("component").agg(F.sum("n_chars").alias("chars")), DOC + " select component, sum(n_chars)::bigint as chars from j group by component"),
    "label_join_shuffle_hash": (lambda s, d: docs(s, d, "doc_id", "lang").join(doc_bins(s, d).hint("shuffle_hash"), F.col("doc_id") == F.col("id")).groupBy("lang").agg(F.countDistinct("component").alias("bins")), DOC + " select lang, count(distinct component) as bins from j group by lang"),
    "embedding_pairs_theta": (lambda s, d: W.embedding(s, d)[1], "select a.vec_id as src, b.vec_id as dst from embeddings a, embeddings b where a.vec_id < b.vec_id and list_dot_product(a.embedding::double[], b.embedding::double[]) > 0.4"),
    "read_interval_overlap": (interval_overlap, f"with r as (select read_id, origin, start as s, start + length(seq) as e from ({oracles.reads(oracles.SIZE, oracles.STEP, start=True)})) select a.read_id as a, b.read_id as b from r a join r b using (origin) where a.read_id < b.read_id and least(a.e, b.e) - greatest(a.s, b.s) >= 31"),
    "event_asof_order": (asof_order, "select event_id, last_click from (select *, last_value(case when event_type = 'click' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as last_click from events) where event_type = 'purchase'"),
    "session_gap_join": (gap_join, "select a.event_id as e1, b.event_id as e2 from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 30 minutes"),
    "seed_grid": (lambda s, d: W.t(s, d, "region", "r_regionkey").crossJoin(W.t(s, d, "nation", "n_nationkey")).filter("n_nationkey % 5 = r_regionkey"), "select r_regionkey, n_nationkey from region, nation where n_nationkey % 5 = r_regionkey"),
    "component_sizes": (lambda s, d: metrics.component_sizes(doc_bins(s, d)), SIZES + " select * from s"),
    "size_histogram": (lambda s, d: metrics.size_histogram(doc_bins(s, d)), SIZES + " select size, count(*) as components from s group by size"),
    "bins_over_5": (lambda s, d: metrics.larger_than(doc_bins(s, d), 5), SIZES + " select * from s where size > 5"),
    "kmer_spectrum": (lambda s, d: sequences.kmer_occurrences(W.mixed_reads(s, d)).groupBy("kmer").count().groupBy(F.col("count").alias("multiplicity")).agg(F.count(F.lit(1)).alias("kmers")), f"select n as multiplicity, count(*) as kmers from (select count(*) as n from ({oracles.kmers(oracles.MIXED)}) group by kmer) group by n"),
    "distinct_kmers": (lambda s, d: sequences.kmer_occurrences(W.mixed_reads(s, d)).agg(F.countDistinct("kmer").alias("kmers")), f"select count(distinct kmer) as kmers from ({oracles.kmers(oracles.MIXED)})"),
    "approx_distinct_kmers": (approx_kmers, f"select count(distinct kmer) as kmers, true as within_5_percent from ({oracles.kmers(oracles.MIXED)})"),
    "bins_by_lang_source_cube": (cubes("cube"), DOC + " select lang, source, count(distinct component) as bins, count(*) as docs from j group by cube (lang, source)"),
    "bins_by_lang_source_rollup": (cubes("rollup"), DOC + " select lang, source, count(distinct component) as bins, count(*) as docs from j group by rollup (lang, source)"),
    "bins_grouping_sets": (sets, DOC + " select lang, source, count(*) as docs from j group by grouping sets ((lang), (source), ())"),
    "size_percentiles": (lambda s, d: metrics.component_sizes(doc_bins(s, d)).agg(F.percentile("size", 0.5).alias("median"), F.max("size").alias("most")), SIZES + " select quantile_cont(size, 0.5)::double as median, max(size) as most from s"),
    "small_bin_members": (lambda s, d: doc_bins(s, d).groupBy("component").agg(F.array_join(F.transform(F.sort_array(F.collect_set("id")), lambda x: x.cast("string")), ",").alias("members"), F.count(F.lit(1)).alias("n")).filter("n between 2 and 4"), f"with {B} select component, string_agg(id::varchar, ',' order by id) as members, count(*) as n from b group by component having count(*) between 2 and 4"),
    "bins_by_lang_pivot": (lambda s, d: joined(s, d).groupBy("component").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).na.fill(0), DOC + " select component, count(*) filter (lang = 'de') as de, count(*) filter (lang = 'en') as en, count(*) filter (lang = 'es') as es, count(*) filter (lang = 'fr') as fr from j group by component"),
    "rank_bins": (ranks, SIZES + " select component, size, row_number() over (order by size desc, component) as number, rank() over (order by size desc) as rank, dense_rank() over (order by size desc) as dense from s where size > 1"),
    "next_event": (lambda s, d: W.event_chain(s, d), "select src, dst from (select event_id as src, lead(event_id) over (partition by user_id order by ts, event_id) as dst from events) where dst is not null"),
    "running_component_share": (share, DOC + " select doc_id, component, sum(n_chars) over (partition by component order by doc_id rows unbounded preceding)::bigint as running_chars from j"),
    "range_frame_hourly": (hourly, "select event_id, count(*) over (partition by user_id order by s range between 3600 preceding and current row) as hour_events from (select event_id, user_id, floor(epoch_us(ts) / 1000000.0)::bigint as s from events)"),
    "top_bins": (lambda s, d: metrics.component_sizes(doc_bins(s, d)).orderBy(F.desc("size"), "component").limit(10), SIZES + " select * from s order by size desc, component limit 10"),
    "top_k_reads_per_bin": (top_reads, DOC + " select component, doc_id, rank from (select component, doc_id, row_number() over (partition by component order by n_chars desc, doc_id) as rank from j) where rank <= 3"),
    "offset_page": (lambda s, d: doc_bins(s, d).orderBy("id").offset(20).limit(10), f"with {B} select id, component from b order by id limit 10 offset 20"),
    "union_edge_sets": (lambda s, d: W.order_part(50)(s, d).union(W.order_part(49)(s, d)).distinct(), f"select a as src, b as dst from ({oracles.order_part(49)})"),
    "intersect_kmers_lang": (lambda s, d: kmers_of(s, d, "en").intersect(kmers_of(s, d, "de")), f"select kmer from ({kmer_sql('en')}) intersect select kmer from ({kmer_sql('de')})"),
    "except_kmers_lang": (lambda s, d: kmers_of(s, d, "es").exceptAll(kmers_of(s, d, "en")).distinct(), f"select distinct kmer from (select kmer from ({kmer_sql('es')}) except all select kmer from ({kmer_sql('en')}))"),
    "scalar_functions": (scalars, "with x as (select *, string_split(lower(text), ' ') as w from documents) select doc_id, md5(text) as digest, reverse(substr(text, 1, 8)) as back, doc_id % 7 as part, greatest(n_chars, 500) as most, least(n_chars, 500) as least, doc_id * 4 as four, len(w) as words, array_to_string(w[1:2], '-') as two, list_max(list_transform(w, lambda y: length(y))) as longest, list_sum(list_transform(w, lambda y: length(y)))::bigint as letters, case when n_chars > 2000 then 'long' else 'short' end as kind from x"),
    "scalar_dates": (dates, "select o_orderkey, year(o_orderdate)::bigint as year, date_diff('day', date '1992-01-01', o_orderdate::date) as days, strftime(o_orderdate, '%Y-%m') as month from orders"),
    "json_props": (json_props, "select (props->>'$.k')::bigint as k, count(*) as events from events group by 1"),
    "map_functions": (maps, DOC + ", l as (select component, lang, count(*) as n from j group by all) select component, count(*) filter (n > 1) as repeated_langs from l group by component"),
    "recursive_cte_reach": (recursive_reach, f"with recursive arcs as materialized (select a as s, b as t from ({oracles.GEO_EDGES}) union select b, a from ({oracles.GEO_EDGES})), f(id, level) as (select 3::bigint, 0 union select t, level + 1 from f join arcs on s = id where level < 3) select id, min(level)::int as level from f group by id"),
    "tumbling_hour": (lambda s, d: E.tumbling_windows(W.t(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", "events"), "select strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') as start, event_type, count(*) as events from events group by all"),
    "sliding_hour": (lambda s, d: E.sliding_windows(W.t(s, d, "events")).select(F.date_format("start", "yyyy-MM-dd HH:mm").alias("start"), "events"), "select strftime(time_bucket(interval 30 minutes, ts) - h * interval 30 minutes, '%Y-%m-%d %H:%M') as start, count(*) as events from events, (values (0), (1)) v(h) group by 1"),
    "session_30m": (lambda s, d: E.session_windows(W.t(s, d, "events")).groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("events").alias("most")), "with x as (select user_id, ts, case when epoch_us(ts) - lag(epoch_us(ts)) over (partition by user_id order by ts) < 1800000000 then 0 else 1 end as new from events), g as (select user_id, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from x), c as (select user_id, k, count(*) as n from g group by all) select user_id, count(*) as sessions, max(n) as most from c group by user_id"),
    "incremental_bins": (incremental, oracles.bins(oracles.kmers(oracles.MIXED), f"select read_id from ({oracles.MIXED})")),
}

QUERIES = {name: pair[0] for name, pair in TABLE.items()}
ORACLES = {name: pair[1] for name, pair in TABLE.items() if pair[1]}
