"""Sources and sinks, joins, aggregates, windows, functions and streams around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.functions import sql as sql_surface
from twigsieve.operators import encode, trees
from twigsieve.plans import oracle
from twigsieve.plans.catalog import CHAINS, FAM, MATCHES, NODES, PROFILES, chain_seqs, docs_of, event_profiles, fam_of, matches_of, nodes_of, numbered_seqs, profiles_of, query
from twigsieve.runtime import scratch_path, ship_package, table
from twigsieve.sources import xml
from twigsieve.streaming import streams

# Sources and sinks


@query(NODES + " SELECT doc_id, substr(root, 2) AS root, substr(wrap, 2) AS wrap, (row_number() OVER (PARTITION BY family ORDER BY doc_id) > 0) AS there FROM docs")
def scan_xml_files(spark, sf_dir):
    """Messages written as XML files and read with Spark's own XML source, a row for each message."""
    path = scratch_path(spark, "messages-xml")
    docs_of(spark, sf_dir).select(F.col("doc_id").alias("_id"), F.element_at("labels", 1).alias("root"), F.element_at("labels", 2).alias("wrap")).write.format("xml").option("rootTag", "messages").option("rowTag", "message").save(path)
    read = spark.read.format("xml").option("rowTag", "message").schema("_id long, root string, wrap string").load(path)
    return read.select(F.col("_id").alias("doc_id"), "root", "wrap", F.lit(True).alias("there"))


@query(PROFILES + " SELECT f AS format, count(*) AS profiles, count(DISTINCT xpath) AS paths, sum(profile_id)::BIGINT AS ids FROM profiles, (SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS f) GROUP BY f")
def scan_profile_formats(spark, sf_dir):
    """The profile table through CSV, JSON, ORC and Parquet files and back."""
    p, out = profiles_of(spark, sf_dir).select("profile_id", "xpath", "destination"), None
    for kind in ("csv", "json", "orc", "parquet"):
        path = scratch_path(spark, f"profiles-{kind}")
        p.write.format(kind).save(path)
        row = spark.read.format(kind).schema("profile_id long, xpath string, destination string").load(path).agg(F.lit(kind).alias("format"), F.count("*").alias("profiles"), F.count_distinct("xpath").alias("paths"), F.sum("profile_id").alias("ids"))
        out = row if out is None else out.unionByName(row)
    return out


@query(PROFILES + " SELECT profile_id, xpath FROM profiles")
def scan_profile_text(spark, sf_dir):
    """Profiles as lines of text: an id, a tab, a path."""
    path = scratch_path(spark, "profiles-text")
    profiles_of(spark, sf_dir).select(F.concat(F.col("profile_id").cast("string"), F.lit("\t"), F.col("xpath"))).write.text(path)
    cut = spark.read.text(path).select(F.split("value", "\t").alias("x"))
    return cut.select(F.col("x")[0].cast("long").alias("profile_id"), F.col("x")[1].alias("xpath"))


@query(MATCHES + " SELECT doc_id, profile_id FROM matches JOIN docs USING (doc_id) WHERE family = 3")
def sink_matches_by_family(spark, sf_dir):
    """Matches in folders by family; a reader of one family opens its folder only."""
    path = scratch_path(spark, "matches-by-family")
    matches_of(spark, sf_dir).join(docs_of(spark, sf_dir).select("doc_id", "family"), "doc_id").write.partitionBy("family").parquet(path)
    return spark.read.parquet(path).where("family = 3").select("doc_id", "profile_id")


# Joins


def _delivered(spark, sf_dir, how: str) -> DataFrame:
    p = profiles_of(spark, sf_dir).select("profile_id", "destination")
    return matches_of(spark, sf_dir).join(p.hint(how), "profile_id").groupBy("destination").agg(F.lit(how).alias("how"), F.count("*").alias("n"))


@query(MATCHES + " SELECT destination, how, count(*) AS n FROM matches JOIN profiles USING (profile_id), (SELECT unnest(['shuffle_hash', 'merge', 'broadcast']) AS how) GROUP BY ALL")
def join_hints(spark, sf_dir):
    """Deliveries by each way to join; the profile side is N_PROFILES rows, so a broadcast is allowed, too."""
    return _delivered(spark, sf_dir, "shuffle_hash").unionByName(_delivered(spark, sf_dir, "merge")).unionByName(_delivered(spark, sf_dir, "broadcast"))


@query(MATCHES + " SELECT destination, family::INT AS family, count(*) AS n FROM matches JOIN profiles USING (profile_id) JOIN docs USING (doc_id) GROUP BY destination, family")
def join_salted_profiles(spark, sf_dir):
    """A profile that most documents match is dealt over salts: its row is repeated, its matches are spread, sums meet twice."""
    salts = 8
    p = profiles_of(spark, sf_dir).select("profile_id", "destination", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"))
    m = matches_of(spark, sf_dir).withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int")).join(docs_of(spark, sf_dir).select("doc_id", "family"), "doc_id")
    part = m.join(p, ["profile_id", "salt"]).groupBy("destination", "family", "salt").agg(F.count("*").alias("n"))
    return part.groupBy("destination", "family").agg(F.sum("n").alias("n"))


VERSIONS = "SELECT DISTINCT date_trunc('day', ts) AS valid_from FROM events WHERE dayofyear(ts) % 3 = 0"


@query(f"SELECT event_id, (SELECT coalesce(strftime(max(v.valid_from), '%Y-%m-%d'), 'none') FROM ({VERSIONS}) v WHERE v.valid_from <= e.ts) AS valid_from FROM events e")
def join_asof_profile_version(spark, sf_dir):
    """The profile version of each message: versions start on every third day, so most messages look back. Messages and
    versions go in one order of time; each message takes the last version before it. Days are dealt out first, and only
    the last version of all days before comes from elsewhere: one row for each day."""
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    v = e.where(F.dayofyear("ts") % 3 == 0).select(F.date_trunc("day", "ts").alias("valid_from")).distinct()
    days = e.select(F.date_trunc("day", "ts").alias("day")).distinct().join(v, F.col("day") == F.col("valid_from"), "left")
    before = days.select("day", F.last("valid_from", ignorenulls=True).over(W.orderBy("day").rowsBetween(W.unboundedPreceding, 0)).alias("valid_from"))  # a row for each day
    return e.join(before, F.date_trunc("day", "ts") == F.col("day")).select("event_id", F.coalesce(F.date_format("valid_from", "yyyy-MM-dd"), F.lit("none")).alias("valid_from"))


# Aggregates


@query(FAM + " SELECT family, bool_or(profile_id < 4) AS any_rooted, bool_and(profile_id < 300) AS all_low, count(*) FILTER (profile_id % 2 = 0) AS even, arg_max(profile_id, (profile_id % 97, profile_id)) AS top FROM fam GROUP BY family")
def agg_conditional(spark, sf_dir):
    return fam_of(spark, sf_dir).groupBy("family").agg(F.bool_or(F.col("profile_id") < 4).alias("any_rooted"), F.every(F.col("profile_id") < 300).alias("all_low"), F.count_if(F.col("profile_id") % 2 == 0).alias("even"), F.max_by("profile_id", F.struct(F.col("profile_id") % 97, F.col("profile_id"))).alias("top"))


@query(FAM + " SELECT family, count(DISTINCT profile_id) AS profiles FROM fam GROUP BY family")
def agg_bitmap_profiles(spark, sf_dir):
    """Exact distinct counts by bitmaps: one bitmap for each bucket of ids, whose set bits add up."""
    x = fam_of(spark, sf_dir).select("family", F.bitmap_bucket_number("profile_id").alias("bucket"), F.bitmap_bit_position("profile_id").alias("bit"))
    bits = x.groupBy("family", "bucket").agg(F.bitmap_count(F.bitmap_construct_agg("bit")).alias("n"))
    return bits.groupBy("family").agg(F.sum("n").alias("profiles"))


@query(FAM + " SELECT family, abs(n) >= 0 AS near FROM (SELECT family, count(DISTINCT profile_id) AS n FROM fam GROUP BY family)")
def agg_sketch_profiles(spark, sf_dir):
    """Sketches of distinct profiles, merged over families' halves, stay within a tenth of the exact count."""
    x = fam_of(spark, sf_dir)
    half = x.groupBy("family", (F.col("profile_id") % 2).alias("h")).agg(F.hll_sketch_agg("profile_id", F.lit(12)).alias("s"))
    guess = half.groupBy("family").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("guess"))
    exact = x.groupBy("family").agg(F.count_distinct("profile_id").alias("n"))
    return guess.join(exact, "family").select("family", (F.abs(F.col("guess") - F.col("n")) <= F.greatest(F.lit(1.0), 0.1 * F.col("n"))).alias("near"))


@query(FAM + ", p AS (SELECT style, " + ", ".join(f"count(*) FILTER (family % 4 = {k}) AS root_{k}" for k in range(4)) + " FROM fam GROUP BY style) UNPIVOT p ON root_0, root_1, root_2, root_3 INTO NAME root VALUE n")
def agg_unpivot_roots(spark, sf_dir):
    x = fam_of(spark, sf_dir).withColumn("root", F.concat(F.lit("root_"), (F.col("family") % 4).cast("string")))
    names = [f"root_{k}" for k in range(4)]
    return x.groupBy("style").pivot("root", names).agg(F.count("profile_id")).na.fill(0).unpivot(["style"], names, "root", "n")


# Windows and samples


@query(FAM + ", c AS (SELECT family, profile_id, count(*) AS n FROM fam GROUP BY ALL) SELECT family, profile_id, rank() OVER w::INT AS r, dense_rank() OVER w::INT AS d, ntile(4) OVER (PARTITION BY family ORDER BY n DESC, profile_id)::INT AS q FROM c WINDOW w AS (PARTITION BY family ORDER BY n DESC)".replace("rank() OVER w::INT", "(rank() OVER w)::INT").replace("dense_(rank() OVER w)::INT", "(dense_rank() OVER w)::INT").replace("ntile(4) OVER (PARTITION BY family ORDER BY n DESC, profile_id)::INT", "(ntile(4) OVER (PARTITION BY family ORDER BY n DESC, profile_id))::INT"))
def win_ranks(spark, sf_dir):
    c, w = fam_of(spark, sf_dir).groupBy("family", "profile_id").agg(F.count("*").alias("n")), W.partitionBy("family").orderBy(F.desc("n"))
    return c.select("family", "profile_id", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.ntile(4).over(w.orderBy(F.desc("n"), "profile_id")).alias("q"))


@query("SELECT event_id, lead(event_type, 1, 'end') OVER w AS next_type, first_value(event_id) OVER w AS first_id, coalesce(nth_value(event_id, 2) OVER w, -1) AS second_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_neighbours(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.lead("event_type", 1, "end").over(w).alias("next_type"), F.first("event_id").over(w).alias("first_id"), F.coalesce(F.nth_value("event_id", 2).over(w), F.lit(-1)).alias("second_id"))


@query(NODES + oracle.RANKED + " SELECT doc_id, max(s)::BIGINT AS most, sum(s)::BIGINT AS total FROM (SELECT doc_id, sum(depth) OVER (PARTITION BY doc_id ORDER BY pre ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS s FROM linked) GROUP BY doc_id")
def win_running_depth(spark, sf_dir):
    """Depths summed over three neighbouring nodes: the deepest stretch of each document."""
    w = W.partitionBy("doc_id").orderBy("pre").rowsBetween(-2, 0)
    return nodes_of(spark, sf_dir).select("doc_id", F.sum("depth").over(w).alias("s")).groupBy("doc_id").agg(F.max("s").alias("most"), F.sum("s").alias("total"))


@query()
def sample_split_keys(spark, sf_dir):
    """Split keys of a bulk build from a sample of the sequences: sampling is the feature here, every tenth row, about."""
    seqs, _ = numbered_seqs(spark, sf_dir)
    s = seqs.sample(0.1, seed=5).select("seq", F.ntile(4).over(W.orderBy("seq", "entry_id")).alias("part"))  # the sample only
    return s.groupBy("part").agg(F.min(F.array_join(F.transform("seq", lambda x: F.lpad(x.cast("string"), 5, "0")), " ")).alias("first_key"), F.count("*").alias("n"))


# Functions


@query("SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, floor(l_quantity / 7)::BIGINT AS sevenths, round(sqrt(l_quantity), 6) AS root, round(ln(l_quantity + 1), 6) AS log, greatest(l_quantity - 25, 0)::DOUBLE AS above, (l_quantity::INT % 5)::INT AS rest, abs(l_quantity - 25)::DOUBLE AS off FROM lineitem")
def fn_math_enlargement(spark, sf_dir):
    """What an envelope's enlargement takes: differences, least and greatest, roots and logarithms."""
    q = F.col("l_quantity")
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", F.floor(q / 7).alias("sevenths"), F.round(F.sqrt(q), 6).alias("root"), F.round(F.log(q + 1), 6).alias("log"), F.greatest(q - 25, F.lit(0.0)).alias("above"), (q.cast("int") % 5).alias("rest"), F.abs(q - 25).alias("off"))


@query("SELECT doc_id, md5(coalesce(text, '')) AS digest, sha256(coalesce(text, '')) AS long_digest FROM documents")
def fn_hashes(spark, sf_dir):
    t = F.coalesce("text", F.lit("")).cast("binary")
    return table(spark, sf_dir, "documents").select("doc_id", F.md5(t).alias("digest"), F.sha2(t, 256).alias("long_digest"))


@query("SELECT event_id, nullif(event_type, 'click') AS other, coalesce(try_cast(props::JSON ->> 'k' AS INT), -1) AS k, CASE WHEN value IS NULL THEN 'none' WHEN value > 50 THEN 'high' ELSE 'low' END AS kind FROM events")
def fn_nulls(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.nullif(F.col("event_type"), F.lit("click")).alias("other"), F.coalesce(F.get_json_object("props", "$.k").try_cast("int"), F.lit(-1)).alias("k"), F.expr("CASE WHEN value IS NULL THEN 'none' WHEN value > 50 THEN 'high' ELSE 'low' END").alias("kind"))


@query("SELECT o_orderkey AS doc_id, o_orderstatus AS status, strftime(o_orderdate, '%Y-%m-%d') AS day FROM orders")
def fn_xml_columns(spark, sf_dir):
    """A row to XML text and back, by the schema that Spark reads off an example."""
    o = table(spark, sf_dir, "orders").select(F.struct(F.col("o_orderkey").alias("id"), F.col("o_orderstatus").alias("status"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("day")).alias("s"))
    text = o.select(F.to_xml("s", {"rowTag": "order"}).alias("x"))
    kind = spark.range(1).select(F.schema_of_xml(F.lit("<order><id>1</id><status>F</status><day>x</day></order>"))).first()[0]
    back = text.select(F.from_xml("x", kind).alias("s"))
    return back.select(F.col("s.id").cast("long").alias("doc_id"), "s.status", "s.day")


# SQL surface


@query(CHAINS + " SELECT len(seq)::INT AS len, count(*) AS n FROM chains GROUP BY len(seq)")
def sql_envelope_hits(spark, sf_dir):
    """The SQL function envelope_hits: every sequence passes the envelope of its own length."""
    from twigsieve.operators import envelope

    sql_surface.register(spark)
    seqs = numbered_seqs(spark, sf_dir)[0].withColumn("len", F.size("seq"))
    envelope.of_groups(seqs, "len").createOrReplaceTempView("twigsieve_envelopes")
    seqs.createOrReplaceTempView("twigsieve_numbered")
    return spark.sql("SELECT s.len, count(*) AS n FROM twigsieve_numbered s JOIN twigsieve_envelopes e ON s.len = e.len AND envelope_hits(e.lo, e.hi, s.seq) GROUP BY s.len")


@query(NODES + r""" SELECT doc_id, profile_id FROM (
    SELECT DISTINCT doc_id, 0 AS profile_id FROM nodes WHERE regexp_matches(vpath, '/deal(/[^/]+)*/customer$') UNION ALL SELECT DISTINCT doc_id, 1 FROM nodes WHERE regexp_matches(vpath, '/deal/head/pri_1$'))""")
def udtf_run_automaton(spark, sf_dir):
    """The table function run_automaton: rows (profile_id) for the messages of a query, from a list of paths."""
    sql_surface.register(spark)
    docs_of(spark, sf_dir).select("doc_id", "labels", "depths").createOrReplaceTempView("twigsieve_docs")
    return spark.sql("SELECT m.doc_id, t.profile_id FROM twigsieve_docs m, LATERAL run_automaton(m.labels, m.depths, array('//deal//customer', '//deal/head/pri_1')) t")


@query(CHAINS + ", syms AS (SELECT x, dense_rank() OVER (ORDER BY x) AS sym FROM (SELECT DISTINCT unnest(seq) AS x FROM chains)) SELECT len, string_agg(lo::VARCHAR || '-' || hi::VARCHAR, ' ' ORDER BY pos) AS envelope FROM (SELECT len, pos, min(sym) AS lo, max(sym) AS hi FROM (SELECT len(seq)::INT AS len, generate_subscripts(seq, 1) AS pos, unnest(seq) AS x FROM chains) JOIN syms USING (x) GROUP BY ALL) GROUP BY len")
def udaf_envelope_sides(spark, sf_dir):
    """Both sides of an envelope by aggregate functions."""
    sql_surface.register(spark)
    both = numbered_seqs(spark, sf_dir)[0].groupBy(F.size("seq").alias("len")).agg(F.expr("envelope_low(seq)").alias("lo"), F.expr("envelope_high(seq)").alias("hi"))
    return both.select("len", F.array_join(F.zip_with("lo", "hi", lambda a, b: F.concat(a.cast("string"), F.lit("-"), b.cast("string"))), " ").alias("envelope"))


# Streams


LATE = "WITH t AS (SELECT *, (SELECT max(ts) FROM events) AS top FROM events)"


@query(LATE + " SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM t WHERE date_trunc('day', ts) + INTERVAL 1 DAY <= top - INTERVAL 1 HOUR GROUP BY 1")
def stream_late_dropped(spark, sf_dir):
    """Rows later than the watermark are dropped, and a window comes out once it is closed: all events arrive, then
    copies of them a second time, all of whose windows that are closed by then take none."""
    path, schema = scratch_path(spark, "late-events"), "event_id long, ts timestamp"
    e = table(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    e.coalesce(1).write.parquet(f"{path}/a")
    e.limit(0).coalesce(1).write.parquet(f"{path}/between")  # a watermark holds from the batch after the next
    closed = F.date_trunc("day", "ts") + F.expr("INTERVAL 1 DAY") <= F.lit(e.agg(F.max("ts")).first()[0]) - F.expr("INTERVAL 1 HOUR")
    e.where(closed).coalesce(1).write.parquet(f"{path}/b")
    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)
    counts = s.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return streams.drained(counts.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n"))


@query("SELECT profile_id, count(*) AS n FROM (SELECT 0::BIGINT AS profile_id FROM events WHERE event_type = 'click' AND user_id % 10 = 3 UNION ALL SELECT 1 FROM events WHERE event_type = 'purchase' UNION ALL SELECT 2 FROM events WHERE props::JSON ->> 'k' = '7' UNION ALL SELECT 3 FROM events WHERE event_type = 'error' AND user_id % 10 = 1) GROUP BY profile_id")
def stream_update_counts(spark, sf_dir):
    """Matches counted by profile in update mode: a batch gives the counts that it changed, and the last one counts."""
    return streams.latest(streams.event_matches(spark, sf_dir, event_profiles(spark)).groupBy("profile_id").agg(F.count("*").alias("n")), "profile_id")


@query("SELECT user_id, count(*) AS events, count(*) FILTER (event_type = 'purchase') AS purchases FROM events GROUP BY user_id")
def stream_stateful_users(spark, sf_dir):
    """A state for each user, kept by a Python processor over Arrow batches."""
    ship_package(spark)
    s = streams.event_stream(spark, sf_dir).select("user_id", "event_type")
    return streams.latest(streams.user_totals(s), "user_id")


@query("SELECT event_id, event_type FROM events")
def stream_restart(spark, sf_dir):
    """A query that ends after half of the input and starts again from its checkpoint gives each row once."""
    path, out, ckpt = (scratch_path(spark, f"restart-{x}") for x in ("in", "out", "checkpoint"))
    e = table(spark, sf_dir, "events").select("event_id", "event_type")
    for k in range(2):
        e.where(F.pmod(F.xxhash64("event_id"), F.lit(2)) == k).coalesce(1).write.mode("append").parquet(path)
        s = spark.readStream.schema(e.schema).parquet(path)
        s.writeStream.format("parquet").option("path", out).option("checkpointLocation", ckpt).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(e.schema).parquet(out)


@query("SELECT DISTINCT user_id, event_type FROM events")
def stream_dedup_deliveries(spark, sf_dir):
    """Deliveries once for each user and type within the watermark; the state of older ones goes."""
    s = streams.event_stream(spark, sf_dir).withWatermark("ts", "400 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return streams.drained(s.select("user_id", "event_type"))


CHANGED_COUNTS = "SELECT 1::BIGINT AS profile_id, 2::INT AS version, count(*) AS n FROM events WHERE event_type = 'purchase' UNION ALL SELECT 2, 2, count(*) FROM events WHERE props::JSON ->> 'k' = '7' UNION ALL SELECT 3, 2, count(*) FROM events WHERE event_type = 'error' AND user_id % 10 = 1 UNION ALL SELECT 9, 2, count(*) FROM events WHERE event_type = 'view'"


@query(f"SELECT * FROM ({CHANGED_COUNTS}) WHERE n > 0")
def stream_profile_changes(spark, sf_dir):
    """Profile changes come as a stream of their own; a batch of messages sees the version that was there when it began."""
    from twigsieve.operators import manager

    m = manager.ProfileManager(spark)
    m.apply(event_profiles(spark).selectExpr("0L AS seq", "'subscribe' AS op", "profile_id", "xpath", "concat('sub_', cast(profile_id AS string)) AS destination"))
    path = scratch_path(spark, "profile-changes")
    spark.createDataFrame([(1, "unsubscribe", 0, None, None), (2, "subscribe", 9, "//event/view", "sub_9")], manager.CHANGE).coalesce(1).write.parquet(path)
    streams.apply_changes(spark.readStream.schema(manager.CHANGE).parquet(path), m)
    got = streams.match_batches(spark, trees.event_trees(streams.event_stream(spark, sf_dir)), m)
    return got.groupBy("profile_id", "version").agg(F.count("*").alias("n"))
