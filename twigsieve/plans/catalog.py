"""Every query of the library by name, and the SQL that gives the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from twigsieve.functions import match as fm
from twigsieve.functions import sql as sql_surface
from twigsieve.operators import encode, filters, index, trees
from twigsieve.operators import profiles as pf
from twigsieve.plans import oracle
from twigsieve.runtime import on_disk, ship_package, table
from twigsieve.sources import xml
from twigsieve.streaming import streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
N_PROFILES = 400
_made: dict[tuple, DataFrame] = {}


def query(sql: str | None = None, name: str | None = None):
    def put(f: Query) -> Query:
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return put


def made(spark: SparkSession, sf_dir: str, what: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A table that several queries read, written once for each session and input."""
    key = (spark.sparkContext.applicationId, sf_dir, what, stamp(spark, sf_dir))
    if key not in _made:
        _made[key] = on_disk(make(), what)
    return _made[key]


def stamp(spark: SparkSession, sf_dir: str) -> tuple[int, ...]:
    """When the tables behind the messages were last written: changed tables are read again."""
    at = [spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{t}.parquet") for t in ("orders", "lineitem", "customer", "part", "supplier")]
    return tuple(p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).getModificationTime() for p in at)


def docs_of(spark: SparkSession, sf_dir: str, doc_sel: int = 50) -> DataFrame:
    return made(spark, sf_dir, f"order-trees-{doc_sel}", lambda: trees.order_trees(spark, sf_dir, doc_sel))


def profiles_of(spark: SparkSession, sf_dir: str, n: int = N_PROFILES, doc_sel: int = 50) -> DataFrame:
    count = table(spark, sf_dir, "orders").count()
    return made(spark, sf_dir, f"profiles-{n}-{doc_sel}", lambda: pf.workload(spark, docs_of(spark, sf_dir, doc_sel), count, n, doc_sel))


def nodes_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return made(spark, sf_dir, "order-nodes", lambda: trees.explode_nodes(docs_of(spark, sf_dir)).drop("attrs"))


def matches_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    return made(spark, sf_dir, "order-matches", lambda: filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir)))


NODES, PROFILES = oracle.nodes(), oracle.nodes() + oracle.profiles(N_PROFILES)
MATCHES = PROFILES + oracle.matches()


# Trees


@query(NODES + oracle.RANKED + " SELECT doc_id, count(*) AS n, md5(string_agg(pre || ',' || post || ',' || depth || ',' || coalesce(parent_pre, -1) || ',' || label, ';' ORDER BY pre)) AS digest FROM linked GROUP BY doc_id")
def tree_nodes_orders(spark, sf_dir):
    """Every node of every message, its numbers and its parent, as a digest for each message."""
    one = F.struct("pre", F.concat_ws(",", "pre", "post", "depth", F.coalesce("parent_pre", F.lit(-1)), "label").alias("s"))
    lists = nodes_of(spark, sf_dir).groupBy("doc_id").agg(F.count("*").alias("n"), F.sort_array(F.collect_list(one)).alias("x"))
    return lists.select("doc_id", "n", F.md5(F.array_join(F.transform("x", lambda x: x["s"]), ";").cast("binary")).alias("digest"))


@query(NODES + " SELECT label, count(*) AS n FROM nodes GROUP BY label")
def tree_label_histogram(spark, sf_dir):
    return nodes_of(spark, sf_dir).groupBy("label").agg(F.count("*").alias("n"))


@query(NODES + " SELECT family::INT AS family, count(DISTINCT doc_id) AS docs, count(*) AS nodes, max(depth)::INT AS max_depth FROM nodes GROUP BY family")
def tree_depth_stats(spark, sf_dir):
    return docs_of(spark, sf_dir).groupBy("family").agg(F.count("*").alias("docs"), F.sum(F.size("labels")).alias("nodes"), F.max(F.array_max("depths")).alias("max_depth"))


@query(
    """WITH t AS (SELECT conv_id, role, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS k FROM conversations)
    SELECT DISTINCT conv_id AS doc_id, 0 AS pre, 0 AS depth, 'conv' AS label FROM t
    UNION ALL SELECT conv_id, (1 + 2 * k)::INT, 1, 'turn' FROM t UNION ALL SELECT conv_id, (2 + 2 * k)::INT, 2, 'role_' || role FROM t"""
)
def tree_nodes_conversations(spark, sf_dir):
    return trees.explode_nodes(trees.conversation_trees(spark, sf_dir)).select("doc_id", "pre", "depth", "label")


@query("SELECT doc_id, (1 + 2 * len(string_split(coalesce(text, ''), chr(10))))::INT AS n_nodes FROM documents")
def tree_nodes_documents(spark, sf_dir):
    return trees.document_trees(spark, sf_dir).select("doc_id", F.size("labels").alias("n_nodes"))


@query("SELECT event_id AS doc_id, 0 AS pre, 'event' AS label FROM events UNION ALL SELECT event_id, 1, event_type FROM events UNION ALL SELECT event_id, 2, 'user_' || (user_id % 10) FROM events")
def tree_nodes_events(spark, sf_dir):
    return trees.event_trees(table(spark, sf_dir, "events")).select("doc_id", F.posexplode("labels").alias("pre", "label"))


# Pages


def pages_of(spark, sf_dir):
    return xml.shred(table(spark, sf_dir, "pages"), "page_id", "html", "html")


BARE = "regexp_replace(regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '<script[^>]*>.*?</script>', '<script>', 'gs'), '<style[^>]*>.*?</style>', '<style>', 'gs')"


@query(f"SELECT page_id, len(regexp_extract_all({BARE}, '<[a-zA-Z]'))::INT AS n FROM pages")
def page_start_tag_counts(spark, sf_dir):
    return pages_of(spark, sf_dir).select(F.col("doc_id").alias("page_id"), F.size("labels").alias("n"))


@query(f"SELECT page_id, href, count(*) AS n FROM (SELECT page_id, unnest(regexp_extract_all({BARE}, '<a href=\"([^\"]*)\"', 1)) AS h, replace(h, '&amp;', '&') AS href FROM pages) GROUP BY ALL")
def page_link_hrefs(spark, sf_dir):
    x = pages_of(spark, sf_dir).select("doc_id", F.explode(F.arrays_zip("labels", "attrs")).alias("x")).where("x.labels = 'a'")
    return x.groupBy(F.col("doc_id").alias("page_id"), F.col("x.attrs")["href"].alias("href")).agg(F.count("*").alias("n"))


@query()
def page_tree_depth(spark, sf_dir):
    return pages_of(spark, sf_dir).select(F.col("doc_id").alias("page_id"), F.array_max("depths").alias("depth"))


# Symbols and sequences


@query(NODES + " SELECT label, (dense_rank() OVER (ORDER BY label))::INT AS sym FROM (SELECT DISTINCT label FROM nodes)")
def symbol_dictionary(spark, sf_dir):
    return encode.symbols(encode.label_counts(docs_of(spark, sf_dir)))


@query(NODES + oracle.SEQUENCES + " SELECT doc_id, seq FROM seqs")
def lps_orders(spark, sf_dir):
    return encode.lps(docs_of(spark, sf_dir)).select("doc_id", F.array_join("seq", " ").alias("seq"))


@query(NODES + oracle.SEQUENCES + " SELECT doc_id, nums AS seq FROM seqs")
def nps_orders(spark, sf_dir):
    return encode.nps(docs_of(spark, sf_dir)).select("doc_id", F.array_join(F.transform("seq", lambda x: x.cast("string")), " ").alias("seq"))


@query(NODES + oracle.RANKED + " SELECT doc_id, (count(*) - 1 + count(*) FILTER (leaf))::INT AS n FROM linked GROUP BY doc_id")
def lps_length_identity(spark, sf_dir):
    return encode.lps(docs_of(spark, sf_dir)).select("doc_id", F.size("seq").alias("n"))


@query("SELECT 'ABCFABABABAF' AS seq")
def lps_example(spark, sf_dir):
    doc = spark.sql("SELECT 0L AS doc_id, 0 AS family, split('F,C,B,A,A,B,A,A,A', ',') AS labels, array(0,1,2,3,1,2,3,3,3) AS depths, array_repeat(cast(map() AS map<string,string>), 9) AS attrs")
    return encode.lps(doc).select(F.array_join("seq", "").alias("seq"))


# Profiles


@query(PROFILES + " SELECT profile_id, xpath, destination FROM profiles")
def profile_registry(spark, sf_dir):
    return profiles_of(spark, sf_dir).select("profile_id", "xpath", "destination")


CHAINS = (
    PROFILES
    + r""", chains AS (
  SELECT profile_id, (want_pri IS NOT NULL)::INT AS chain_no, list_reverse(list_filter(string_split(regexp_replace(xpath, '\[[^\]]*\]', '', 'g'), '/'), lambda x: x <> '')) AS seq FROM profiles
  UNION ALL SELECT profile_id, 0, [want_pri, 'head', 'deal'] FROM profiles WHERE want_pri IS NOT NULL
)"""
)


def chain_steps(spark, sf_dir) -> DataFrame:
    return made(spark, sf_dir, "chain-steps", lambda: pf.parsed(profiles_of(spark, sf_dir)))


def profile_tree(spark, sf_dir) -> DataFrame:
    return made(spark, sf_dir, "profile-nodes", lambda: pf.parsed(profiles_of(spark, sf_dir), pf.node_rows, pf.PROFILE_NODE))


def chain_seqs(spark, sf_dir) -> DataFrame:
    w = F.sort_array(F.collect_list(F.struct((-F.col("step_no")).alias("k"), "label")))
    return chain_steps(spark, sf_dir).groupBy("profile_id", "chain_no").agg(F.transform(w, lambda x: x["label"]).alias("seq"))


@query(CHAINS + " SELECT profile_id, chain_no, array_to_string(seq, ' ') AS seq FROM chains")
def profile_sequences(spark, sf_dir):
    return chain_seqs(spark, sf_dir).select("profile_id", "chain_no", F.array_join("seq", " ").alias("seq"))


@query(CHAINS + " SELECT profile_id, chain_no, (len(seq) - generate_subscripts(seq, 1))::INT AS step_no, unnest(seq) AS label FROM chains")
def profile_chain_steps(spark, sf_dir):
    return chain_steps(spark, sf_dir).select("profile_id", "chain_no", "step_no", "label")


# Envelopes and the index


def numbered_seqs(spark, sf_dir) -> tuple[DataFrame, dict[str, int]]:
    """entry_id, profile_id, chain_no, seq array<int> in alphabetical symbols of the profiles' labels."""
    seqs = made(spark, sf_dir, "chain-seqs", lambda: chain_seqs(spark, sf_dir))
    words = sorted(r[0] for r in seqs.select(F.explode("seq")).distinct().collect())  # the profiles' vocabulary
    sym = {x: i + 1 for i, x in enumerate(words)}
    return encode.as_symbols(seqs, sym).withColumn("entry_id", F.col("profile_id") * 10 + F.col("chain_no")), sym


def names(sym: dict[str, int]):
    back = F.array(*[F.lit(x) for x in sorted(sym, key=sym.get)])
    return lambda c: F.get(back, c - 1)


@query(CHAINS + " SELECT len, pos, min(x) AS lo, max(x) AS hi FROM (SELECT len(seq)::INT AS len, generate_subscripts(seq, 1)::INT AS pos, unnest(seq) AS x FROM chains) GROUP BY ALL")
def envelope_by_length(spark, sf_dir):
    from twigsieve.operators import envelope

    seqs, sym = numbered_seqs(spark, sf_dir)
    e = envelope.of_groups(seqs.withColumn("len", F.size("seq")), "len")
    name = names(sym)
    x = e.select("len", F.posexplode(F.arrays_zip("lo", "hi")).alias("pos", "x"))
    return x.select("len", (F.col("pos") + 1).alias("pos"), name(F.col("x.lo")).alias("lo"), name(F.col("x.hi")).alias("hi"))


LEAVES = (
    CHAINS
    + ", placed AS (SELECT *, (row_number() OVER (ORDER BY seq, profile_id * 10 + chain_no) - 1) // 16 AS node_id FROM chains {where})"
)


def leaf_rows(nodes: DataFrame, sym) -> DataFrame:
    name = names(sym)
    return nodes.where("level = 0").select("node_id", "n_children", "min_len", "max_len", name(F.get("lo", F.lit(0))).alias("lo"), name(F.get("hi", F.lit(0))).alias("hi"))


LEAF_SELECT = " SELECT node_id, count(*) AS n_children, min(len(seq))::INT AS min_len, max(len(seq))::INT AS max_len, min(seq[1]) AS lo, max(seq[1]) AS hi FROM placed GROUP BY node_id"


@query(LEAVES.format(where="") + LEAF_SELECT)
def index_leaf_level(spark, sf_dir):
    seqs, sym = numbered_seqs(spark, sf_dir)
    return leaf_rows(index.bulk_tables(seqs)[0], sym)


@query(LEAVES.format(where="") + ", n0 AS (SELECT count(DISTINCT node_id) AS n FROM placed), n1 AS (SELECT (n + 15) // 16 AS n FROM n0), n2 AS (SELECT (n + 15) // 16 AS n FROM n1) SELECT 0 AS level, n AS nodes FROM n0 UNION ALL SELECT 1, n FROM n1 UNION ALL SELECT 2, n FROM n2 WHERE (SELECT n FROM n1) > 1")
def index_fill_stats(spark, sf_dir):
    return index.bulk_tables(numbered_seqs(spark, sf_dir)[0])[0].groupBy("level").agg(F.count("*").alias("nodes"))


@query()
def index_inserted_shape(spark, sf_dir):
    """Insertion with each split policy: height, nodes, overlap between siblings."""
    seqs = [list(r["seq"]) for r in numbered_seqs(spark, sf_dir)[0].orderBy("entry_id").collect()]  # profile side
    out = []
    for split in ("overlap", "linear", "random"):
        t = index.EnvelopeTree(split=split)
        for i, s in enumerate(seqs):
            t.insert(s, i)
        levels = t.levels()
        shared = sum(a.box.overlap(b.box) for n in levels[-2] for k, a in enumerate(n.entries) for b in n.entries[:k]) if len(levels) > 1 else 0
        out.append((split, len(levels), sum(map(len, levels)), shared, sum(n.box.margin() for n in levels[-1])))
    return spark.createDataFrame(out, "split string, height int, nodes int, leaf_overlap long, leaf_margin long")


# Candidates


BARS = PROFILES + oracle.SEQUENCES + r""", texts AS (SELECT doc_id, '|' || replace(seq, ' ', '||') || '|' AS s FROM seqs), chains AS (
  SELECT profile_id, '%|' || array_to_string(list_reverse(list_filter(string_split(regexp_replace(xpath, '\[[^\]]*\]', '', 'g'), '/'), lambda x: x <> '')), '|%|') || '|%' AS a,
    CASE WHEN want_pri IS NULL THEN '%' ELSE '%|' || want_pri || '|%|head|%|deal|%' END AS b FROM profiles
), candidates AS MATERIALIZED (SELECT doc_id, profile_id FROM texts JOIN chains ON s LIKE a AND s LIKE b)"""


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_envelope(spark, sf_dir):
    return filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), exact=False)


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_sequence_scan(spark, sf_dir):
    return filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), method="sequence_scan", exact=False)


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_envelope_native(spark, sf_dir):
    """The index as tables, the descent as joins, the tests as array folds."""
    seqs, sym = numbered_seqs(spark, sf_dir)
    nodes, entries, height = index.bulk_tables(seqs)
    nodes, entries = on_disk(nodes, "index-nodes"), on_disk(entries, "index-entries")
    doc_seqs = encode.numbered(docs_of(spark, sf_dir), sym).select("doc_id", "seq")
    n_chains = seqs.groupBy("profile_id").agg(F.count("*").alias("chains"))
    return filters.envelope_native(docs_of(spark, sf_dir), doc_seqs, entries, nodes, height, n_chains)


@query(BARS + " SELECT doc_id, profile_id FROM candidates")
def candidates_string_engine(spark, sf_dir):
    """Symbols as characters: every profile chain is a string pattern."""
    seqs, sym = numbered_seqs(spark, sf_dir)
    return filters.by_patterns(encode.numbered(docs_of(spark, sf_dir), sym), seqs.select("profile_id", fm.sequence_pattern(F.col("seq")).alias("pattern")))


@query(BARS.replace("WITH lines", "WITH lines", 1) + oracle.matches() + " SELECT (SELECT count(*) FROM candidates) AS candidates, (SELECT count(*) FROM matches) AS matches")
def false_positive_counts(spark, sf_dir):
    x = filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), measures=True)
    return x.agg(F.sum("candidates").alias("candidates"), F.sum("matches").alias("matches"))


@query()
def twig_false_dismissals(spark, sf_dir):
    """Matches that the whole-twig encoding loses under XPath semantics, and that the default doesn't."""
    exact = matches_of(spark, sf_dir)
    lost = lambda **o: exact.join(filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), **o), ["doc_id", "profile_id"], "left_anti").agg(F.count("*").alias("lost"))
    return lost(encoding="twig").withColumn("encoding", F.lit("twig")).unionByName(lost(encoding="auto").withColumn("encoding", F.lit("auto")))


# Matches: one result, every method and variant

ALL = MATCHES + " SELECT doc_id, profile_id FROM matches"


def match_query(name: str, where: str | None = None, sql_where: str | None = None, oracle_sql: bool = True, **options):
    def run(spark, sf_dir):
        p = profiles_of(spark, sf_dir)
        return filters.match(docs_of(spark, sf_dir), p.where(where) if where else p, **options)

    sql = PROFILES + oracle.matches(sql_where or where or "true") + " SELECT doc_id, profile_id FROM matches"
    query(sql if oracle_sql else None, name)(run)


for _name, _options in {
    "match_env_sequential": {}, "match_env_batch": {"method": "envelope_batch"}, "match_bottom_up": {"method": "bottom_up"}, "match_top_down": {"method": "top_down"},
    "match_unshared_automata": {"method": "unshared"}, "match_label_index": {"method": "label_index"}, "match_label_index_leaf": {"method": "label_index", "key": "leaf"},
    "match_sequence_scan": {"method": "sequence_scan"}, "match_descendant_only_automaton": {"method": "bottom_up", "axes": "descendant_only"},
    "match_value_state": {"method": "bottom_up", "values": "state"}, "match_value_bloom": {"method": "bottom_up", "values": "bloom"}, "match_value_leaf": {"values": "leaf"},
    "match_auto_encoding": {"encoding": "auto"}, "match_per_length_index": {"per_length": True}, "match_insert_index": {"build": "insert"},
    "match_insert_index_linear_split": {"build": "insert", "split": "linear"}, "match_insert_index_random_split": {"build": "insert", "split": "random"}, "match_insert_index_area": {"build": "insert", "enlarge": "area"},
    "match_z_order_index": {"build": "z"}, "match_profile_blocks": {"block": 100}, "match_structure_dedup": {"dedup": True},
}.items():
    match_query(_name, **_options)
match_query("match_rooted", where="profile_id < 4")
match_query("match_brute_force", method="brute_force")
match_query("match_twig", where="xpath LIKE '%[head%'")
match_query("match_value_attribute", where="xpath LIKE '%@qty%'")
match_query("match_first_seen_order", order="first_seen")


@query(ALL)
def match_frequency_order(spark, sf_dir):
    """Symbols by frequency in the documents: prunes differently, answers the same."""
    rank = {r["label"]: r["sym"] for r in encode.symbols(encode.label_counts(docs_of(spark, sf_dir)), "frequency").collect()}  # the tag vocabulary
    return filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), rank=rank)


@query(ALL)
def match_relational(spark, sf_dir):
    steps = made(spark, sf_dir, "tested-steps", lambda: pf.parsed(profiles_of(spark, sf_dir), pf.tested_rows, pf.TESTED_STEP))
    return filters.relational(trees.explode_nodes(docs_of(spark, sf_dir)), steps)


@query(NODES + " SELECT doc_id, 0::BIGINT AS profile_id FROM nodes WHERE regexp_matches(vpath, '/line#qty=13(#[^/]*)?/part/brand_[0-9]+$') AND vpath LIKE '%/deal/%' GROUP BY doc_id")
def match_xpath_builtin(spark, sf_dir):
    """One profile through Spark's own XPath over the messages' text."""
    text = xml.serialise(docs_of(spark, sf_dir))
    return text.where(F.xpath_boolean("xml", F.lit("//deal//line[@qty='13']/part/*[starts-with(name(), 'brand_')]"))).select("doc_id", F.lit(0).cast("long").alias("profile_id"))


# Delivery


@query(MATCHES + " SELECT destination, count(*) AS n FROM (SELECT DISTINCT doc_id, destination FROM matches JOIN profiles USING (profile_id)) GROUP BY destination")
def deliveries_by_destination(spark, sf_dir):
    return filters.route(matches_of(spark, sf_dir), profiles_of(spark, sf_dir)).groupBy("destination").agg(F.count("*").alias("n"))


@query(MATCHES + " SELECT doc_id FROM docs WHERE doc_id NOT IN (SELECT doc_id FROM matches)")
def undelivered_documents(spark, sf_dir):
    return docs_of(spark, sf_dir).select("doc_id").join(matches_of(spark, sf_dir), "doc_id", "left_anti")


@query(MATCHES + " SELECT profile_id, xpath FROM profiles WHERE profile_id NOT IN (SELECT profile_id FROM matches)")
def unmatched_profiles(spark, sf_dir):
    return profiles_of(spark, sf_dir).select("profile_id", "xpath").join(matches_of(spark, sf_dir), "profile_id", "left_anti")


@query("SELECT event_id AS doc_id, u AS profile_id FROM events JOIN (SELECT unnest(range(5)) AS u, unnest(['click', 'view', 'purchase', 'error', 'signup']) AS topic) ON topic = event_type")
def topic_filter(spark, sf_dir):
    subs = spark.createDataFrame(list(enumerate(["click", "view", "purchase", "error", "signup"])), "profile_id long, topic string")
    return filters.topics(table(spark, sf_dir, "events").selectExpr("event_id AS doc_id", "event_type AS topic"), subs)


@query("SELECT event_id AS doc_id, (e * 4 + q)::BIGINT AS profile_id FROM events JOIN (SELECT unnest(range(5)) AS e, unnest(['click', 'view', 'purchase', 'error', 'signup']) AS topic) ON topic = event_type JOIN (SELECT unnest(range(4)) AS q) ON value >= q * 10 AND value < q * 10 + 25")
def predicate_filter(spark, sf_dir):
    subs = spark.createDataFrame([(e * 4 + q, t, q * 10.0, q * 10.0 + 25.0) for e, t in enumerate(["click", "view", "purchase", "error", "signup"]) for q in range(4)], "profile_id long, topic string, at_least double, below double")
    return filters.predicates(table(spark, sf_dir, "events").selectExpr("event_id AS doc_id", "event_type AS topic", "value"), subs)


# Measures


@query(MATCHES + " SELECT (SELECT count(*) FROM docs) AS docs, (SELECT count(DISTINCT doc_id) FROM matches) AS matched")
def doc_selectivity(spark, sf_dir):
    docs = docs_of(spark, sf_dir)
    hit = docs.select("doc_id").join(matches_of(spark, sf_dir), "doc_id", "left_semi")
    return docs.agg(F.count("*").alias("docs")).crossJoin(hit.agg(F.count("*").alias("matched")))  # one row each


@query(MATCHES + f" SELECT {N_PROFILES}::BIGINT AS profiles, (SELECT count(DISTINCT profile_id) FROM matches) AS matched")
def profile_hit_rate(spark, sf_dir):
    return matches_of(spark, sf_dir).agg(F.lit(N_PROFILES).cast("long").alias("profiles"), F.count_distinct("profile_id").alias("matched"))


@query()
def transition_counts(spark, sf_dir):
    """Transitions are made before any verification, so none is run."""
    docs, p = docs_of(spark, sf_dir), profiles_of(spark, sf_dir)
    of = lambda m: filters.match(docs, p, measures=True, exact=False, method=m).agg(F.lit(m).alias("method"), F.sum("transitions").alias("transitions"))
    return of("bottom_up").unionByName(of("top_down")).unionByName(of("unshared"))


@query()
def index_visits(spark, sf_dir):
    docs, p = docs_of(spark, sf_dir), profiles_of(spark, sf_dir)
    cols = [F.sum(c).alias(c) for c in ("visits", "leaf_tests", "candidates", "matches")]
    of = lambda name, **o: filters.match(docs, p, measures=True, **o).agg(F.lit(name).alias("variant"), *cols)
    return of("sequential").unionByName(of("batch", method="envelope_batch")).unionByName(of("insert", build="insert")).unionByName(of("scan", method="sequence_scan"))


METHODS = ("envelope_sequential", "envelope_batch", "bottom_up", "top_down", "sequence_scan", "label_index")


@query(MATCHES + f" SELECT unnest([{', '.join(repr(m) for m in METHODS)}]) AS method, (SELECT count(*) FROM matches) AS n, 0::BIGINT AS differing")
def method_agreement(spark, sf_dir):
    return filters.agreement(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), METHODS)


# Other corpora


@query()
def match_pages(spark, sf_dir):
    p = spark.createDataFrame(list(enumerate(["//nav/ul/li/a", "//article//b", '//li/a[@href="/The"]', "/html/body/footer", "//p/b//p"])), "profile_id long, xpath string")
    return filters.match(pages_of(spark, sf_dir), p)


@query(
    """SELECT DISTINCT conv_id AS doc_id, 0::BIGINT AS profile_id FROM conversations WHERE role = 'system'
    UNION ALL SELECT DISTINCT conv_id, 1 FROM conversations c WHERE role = 'assistant' AND EXISTS (SELECT 1 FROM conversations s WHERE s.conv_id = c.conv_id AND s.role = 'system')"""
)
def match_conversations(spark, sf_dir):
    p = spark.createDataFrame(list(enumerate(["//turn/role_system", "//conv[turn/role_system]//role_assistant"])), "profile_id long, xpath string")
    return filters.match(trees.conversation_trees(spark, sf_dir), p)


@query("SELECT doc_id, 0::BIGINT AS profile_id FROM documents WHERE lang = 'en' UNION ALL SELECT doc_id, 1 FROM documents JOIN labels USING (doc_id) WHERE toxic = 1")
def match_documents_labels(spark, sf_dir):
    p = spark.createDataFrame(list(enumerate(['//doc[@lang="en"]/para', '//doc[@toxic="1"]'])), "profile_id long, xpath string")
    return filters.match(trees.document_trees(spark, sf_dir), p)


SESSIONS = """WITH gaps AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS opens FROM events),
  numbered AS (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM gaps),
  sessions AS (SELECT user_id, s, arg_min(event_id, (ts, event_id)) AS doc_id, count(*) AS n, bool_or(event_type = 'signup') AS signup, bool_or(event_type = 'purchase') AS purchase FROM numbered GROUP BY ALL)"""


@query(SESSIONS + " SELECT doc_id, 0::BIGINT AS profile_id FROM sessions WHERE signup AND purchase UNION ALL SELECT doc_id, 1 FROM sessions WHERE purchase")
def match_event_sessions(spark, sf_dir):
    p = spark.createDataFrame(list(enumerate(["//session[event/signup]//purchase", "/session/event/purchase"])), "profile_id long, xpath string")
    return filters.match(trees.session_trees(table(spark, sf_dir, "events")), p)


# Joins, aggregations, windows and set operations around the methods


@query(MATCHES + " SELECT family::INT AS family, count(*) AS n FROM docs WHERE doc_id IN (SELECT doc_id FROM matches) GROUP BY family")
def join_semi_matched_docs(spark, sf_dir):
    return docs_of(spark, sf_dir).join(matches_of(spark, sf_dir), "doc_id", "left_semi").groupBy("family").agg(F.count("*").alias("n"))


@query("SELECT o_orderkey AS doc_id FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def join_left_orders_without_lines(spark, sf_dir):
    o, li = table(spark, sf_dir, "orders").select("o_orderkey"), table(spark, sf_dir, "lineitem").select("l_orderkey").distinct()
    return o.join(li, o["o_orderkey"] == li["l_orderkey"], "left").where("l_orderkey IS NULL").select(F.col("o_orderkey").alias("doc_id"))


@query(NODES + " SELECT a.label AS above, d.label AS below, count(*) AS n FROM nodes a JOIN nodes d ON a.doc_id = d.doc_id AND a.depth <= 1 AND d.key LIKE a.key || '.%' GROUP BY ALL")
def join_range_ancestors(spark, sf_dir):
    n = nodes_of(spark, sf_dir)
    a = n.where("depth <= 1").select("doc_id", F.col("pre").alias("lo"), F.col("last").alias("hi"), F.col("label").alias("above"))
    return a.join(n, "doc_id").where("pre > lo AND pre <= hi").groupBy("above", F.col("label").alias("below")).agg(F.count("*").alias("n"))


FAM = MATCHES + ", fam AS (SELECT family::INT AS family, style::INT AS style, profile_id FROM matches JOIN docs USING (doc_id))"


def fam_of(spark, sf_dir):
    d = docs_of(spark, sf_dir).select("doc_id", "family", F.expr("family div 4").cast("int").alias("style"))
    return matches_of(spark, sf_dir).join(d, "doc_id").select("family", "style", "profile_id")


@query(FAM + " SELECT coalesce(family, -1) AS family, coalesce(style, -1) AS style, count(*) AS n FROM fam GROUP BY ROLLUP (style, family)")
def agg_rollup_family_style(spark, sf_dir):
    return fam_of(spark, sf_dir).rollup("style", "family").agg(F.count("*").alias("n")).select(F.coalesce("family", F.lit(-1)).alias("family"), F.coalesce("style", F.lit(-1)).alias("style"), "n")


@query(FAM + " SELECT coalesce(style, -1) AS style, coalesce(root, -1) AS root, count(*) AS n, grouping_id(style, root)::BIGINT AS g FROM (SELECT style, family % 4 AS root FROM fam) GROUP BY CUBE (style, root)")
def agg_cube_root_style(spark, sf_dir):
    return fam_of(spark, sf_dir).withColumn("root", F.col("family") % 4).cube("style", "root").agg(F.count("*").alias("n"), F.grouping_id().alias("g")).select(F.coalesce("style", F.lit(-1)).alias("style"), F.coalesce("root", F.lit(-1)).alias("root"), "n", "g")


@query(FAM + " SELECT coalesce(style, -1) AS style, coalesce(family, -1) AS family, count(*) AS n FROM fam GROUP BY GROUPING SETS ((style), (family), ())")
def agg_grouping_sets(spark, sf_dir):
    fam_of(spark, sf_dir).createOrReplaceTempView("twigsieve_fam")
    return spark.sql("SELECT coalesce(style, -1) AS style, coalesce(family, -1) AS family, count(*) AS n FROM twigsieve_fam GROUP BY GROUPING SETS ((style), (family), ())")


@query(FAM + " SELECT family, count(DISTINCT profile_id) AS profiles FROM fam GROUP BY family")
def agg_distinct_profiles(spark, sf_dir):
    return fam_of(spark, sf_dir).groupBy("family").agg(F.count_distinct("profile_id").alias("profiles"))


@query()
def agg_approx_distinct_profiles(spark, sf_dir):
    return fam_of(spark, sf_dir).groupBy("family").agg(F.approx_count_distinct("profile_id").alias("profiles"))


@query(FAM + " SELECT style, " + ", ".join(f"count(*) FILTER (family % 4 = {k}) AS root_{k}" for k in range(4)) + " FROM fam GROUP BY style")
def agg_pivot_roots(spark, sf_dir):
    x = fam_of(spark, sf_dir).withColumn("root", F.concat(F.lit("root_"), (F.col("family") % 4).cast("string")))
    return x.groupBy("style").pivot("root", [f"root_{k}" for k in range(4)]).agg(F.count("profile_id")).na.fill(0)


@query(FAM + ", c AS (SELECT family, profile_id, count(*) AS n FROM fam GROUP BY ALL) SELECT * FROM (SELECT *, (row_number() OVER (PARTITION BY family ORDER BY n DESC, profile_id))::INT AS r FROM c) WHERE r <= 3")
def win_top_profiles_per_family(spark, sf_dir):
    c = fam_of(spark, sf_dir).groupBy("family", "profile_id").agg(F.count("*").alias("n"))
    return c.withColumn("r", F.row_number().over(W.partitionBy("family").orderBy(F.desc("n"), "profile_id"))).where("r <= 3")


@query("SELECT event_id, coalesce(epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)), -1) AS gap_us FROM events")
def win_event_gaps(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return events.select("event_id", F.coalesce(F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(w)), F.lit(-1)).alias("gap_us"))


@query(MATCHES + " SELECT profile_id, count(*) AS n FROM matches GROUP BY profile_id ORDER BY n DESC, profile_id LIMIT 10")
def topk_hot_profiles(spark, sf_dir):
    return matches_of(spark, sf_dir).groupBy("profile_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "profile_id").limit(10)


@query(ALL)
def set_union_methods(spark, sf_dir):
    a, b = (filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), method=m) for m in ("bottom_up", "envelope_sequential"))
    return a.union(b).distinct()


@query(ALL)
def set_intersect_methods(spark, sf_dir):
    a, b = (filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), method=m) for m in ("bottom_up", "envelope_batch"))
    return a.intersect(b)


@query(BARS + oracle.matches() + " SELECT doc_id, profile_id FROM candidates EXCEPT SELECT doc_id, profile_id FROM matches")
def set_except_false_positives(spark, sf_dir):
    return filters.match(docs_of(spark, sf_dir), profiles_of(spark, sf_dir), exact=False).exceptAll(matches_of(spark, sf_dir))


# Functions


@query("SELECT p_partkey, replace(lower(p_brand), '#', '_') AS tag, length(p_name)::INT AS n, split_part(p_name, ' ', 1) AS head, lpad(p_size::VARCHAR, 4, '0') AS padded FROM part")
def fn_string_tags(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.replace(F.lower("p_brand"), F.lit("#"), F.lit("_")).alias("tag"), F.length("p_name").alias("n"), F.split("p_name", " ")[0].alias("head"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"))


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, dayofweek(o_orderdate)::INT + 1 AS dow, datediff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS days FROM orders")
def fn_date_attrs(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofweek("o_orderdate").alias("dow"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01")).alias("days"))


@query(CHAINS + " SELECT profile_id, chain_no, len(seq)::INT AS n, len(list_distinct(seq))::INT AS labels, list_contains(seq, 'part') AS has_part FROM chains")
def fn_array_paths(spark, sf_dir):
    return chain_seqs(spark, sf_dir).select("profile_id", "chain_no", F.size("seq").alias("n"), F.size(F.array_distinct("seq")).alias("labels"), F.array_contains("seq", "part").alias("has_part"))


@query("SELECT o_orderkey AS doc_id, strftime(o_orderdate, '%Y-%m-%d') AS date, (round(o_totalprice * 100)::BIGINT)::VARCHAR AS total FROM orders")
def fn_map_attributes(spark, sf_dir):
    return docs_of(spark, sf_dir).select("doc_id", F.get("attrs", F.lit(2))["date"].alias("date"), F.get("attrs", F.lit(2))["total"].alias("total"))


@query("SELECT event_id, (props::JSON ->> 'k')::INT AS k FROM events")
def fn_json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@query(NODES + " SELECT doc_id, count(*)::INT AS n FROM nodes GROUP BY doc_id")
def fn_xml_roundtrip(spark, sf_dir):
    return xml.shred(xml.serialise(docs_of(spark, sf_dir))).select("doc_id", F.size("labels").alias("n"))


# SQL surface


@query(BARS + " SELECT profile_id, count(*) AS n FROM candidates WHERE profile_id IN (SELECT profile_id FROM profiles WHERE want_pri IS NULL) GROUP BY profile_id")
def sql_subsequence_udf(spark, sf_dir):
    """Each distinct sequence is held against the documents that have the label fewest sequences have (and its top one)."""
    sql_surface.register(spark)
    chain_seqs(spark, sf_dir).createOrReplaceTempView("twigsieve_chains")
    words = {r[0]: i for i, r in enumerate(spark.sql("SELECT DISTINCT explode(seq) FROM twigsieve_chains").collect(), 1)}  # the profiles' vocabulary
    known = F.array(*[F.lit(x) for x in words]) if words else F.expr("cast(array() AS array<string>)")
    docs_of(spark, sf_dir).createOrReplaceTempView("twigsieve_docs")
    docs = encode.numbered(docs_of(spark, sf_dir), words)
    docs.select("doc_id", F.transform("seq", lambda i: F.get(known, i - 1)).alias("seq")).createOrReplaceTempView("twigsieve_seqs")
    return spark.sql(
        """WITH alone AS (SELECT profile_id, seq FROM twigsieve_chains WHERE profile_id NOT IN (SELECT profile_id FROM twigsieve_chains WHERE chain_no = 1)),
        distinct_seqs AS (SELECT DISTINCT seq FROM alone),
        spread AS (SELECT x, count(*) AS n FROM (SELECT explode(array_distinct(seq)) AS x FROM distinct_seqs) GROUP BY x),
        keyed AS (SELECT seq, min_by(x, struct(n, x)) AS key FROM (SELECT seq, explode(array_distinct(seq)) AS x FROM distinct_seqs) JOIN spread USING (x) GROUP BY seq),
        found AS (SELECT /*+ BROADCAST(c) */ c.seq, count(*) AS n FROM (SELECT seq, explode(array_distinct(seq)) AS key FROM twigsieve_seqs) d JOIN keyed c
          ON c.key = d.key AND array_contains(d.seq, element_at(c.seq, -1)) AND is_subsequence(c.seq, d.seq) GROUP BY c.seq
          UNION ALL SELECT seq, (SELECT count(*) FROM twigsieve_docs) FROM distinct_seqs WHERE size(seq) = 0)
        SELECT a.profile_id, f.n FROM alone a JOIN found f ON a.seq = f.seq WHERE f.n > 0"""
    )


@query(NODES + " SELECT label, count(*) AS n FROM nodes GROUP BY label")
def udtf_shred(spark, sf_dir):
    sql_surface.register(spark)
    xml.serialise(docs_of(spark, sf_dir)).createOrReplaceTempView("twigsieve_messages")
    return spark.sql("SELECT t.label, count(*) AS n FROM twigsieve_messages m, LATERAL shred(m.xml, 'xml') t GROUP BY t.label")


@query(CHAINS + ", syms AS (SELECT x, dense_rank() OVER (ORDER BY x) AS sym FROM (SELECT DISTINCT unnest(seq) AS x FROM chains)) SELECT len, string_agg(lo::VARCHAR, ' ' ORDER BY pos) AS lo FROM (SELECT len, pos, min(sym) AS lo FROM (SELECT len(seq)::INT AS len, generate_subscripts(seq, 1) AS pos, unnest(seq) AS x FROM chains) JOIN syms USING (x) GROUP BY ALL) GROUP BY len")
def udaf_envelope(spark, sf_dir):
    sql_surface.register(spark)
    seqs, _ = numbered_seqs(spark, sf_dir)
    return seqs.groupBy(F.size("seq").alias("len")).agg(F.expr("envelope_low(seq)").alias("lo")).select("len", F.array_join(F.transform("lo", lambda x: x.cast("string")), " ").alias("lo"))


# Streams, replayed


def event_profiles(spark):
    return spark.createDataFrame(list(enumerate(["//click/user_3", "//event/purchase", '//event[@k="7"]', "/event/error//user_1"])), "profile_id long, xpath string")


@query("SELECT event_id AS doc_id, 0::BIGINT AS profile_id FROM events WHERE event_type = 'click' AND user_id % 10 = 3 UNION ALL SELECT event_id, 1 FROM events WHERE event_type = 'purchase' UNION ALL SELECT event_id, 2 FROM events WHERE props::JSON ->> 'k' = '7' UNION ALL SELECT event_id, 3 FROM events WHERE event_type = 'error' AND user_id % 10 = 1")
def stream_match_events(spark, sf_dir):
    return streams.drained(streams.event_matches(spark, sf_dir, event_profiles(spark)))


@query("SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling_counts(spark, sf_dir):
    s = streams.event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"))
    return streams.drained(s.select("event_type", F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n"), "complete")


@query("SELECT d AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 6 HOURS, ts), time_bucket(INTERVAL 6 HOURS, ts) - INTERVAL 6 HOURS]) AS d FROM events) GROUP BY d")
def stream_sliding_counts(spark, sf_dir):
    s = streams.event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count("*").alias("n"))
    return streams.drained(s.select(F.col("window.start").alias("start"), "n"), "complete")


@query(SESSIONS + " SELECT user_id, count(*) AS sessions, sum(n)::BIGINT AS events FROM sessions GROUP BY user_id")
def stream_session_docs(spark, sf_dir):
    s = streams.event_stream(spark, sf_dir).withWatermark("ts", "1 hour").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    done = streams.drained(s.select("user_id", "n"), "complete")
    return done.groupBy("user_id").agg(F.count("*").alias("sessions"), F.sum("n").alias("events"))


@query("SELECT p.event_id, c.event_id AS click_id FROM events p JOIN events c ON p.event_type = 'purchase' AND c.event_type = 'click' AND c.user_id = p.user_id AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 2 HOURS")
def stream_interval_join(spark, sf_dir):
    e = streams.event_stream(spark, sf_dir)
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", F.col("ts").alias("pts")).withWatermark("pts", "1 hour")
    c = e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), F.col("user_id").alias("cu"), F.col("ts").alias("cts")).withWatermark("cts", "1 hour")
    return streams.drained(p.join(c, F.expr("user_id = cu AND cts <= pts AND cts >= pts - INTERVAL 2 HOURS")).select("event_id", "click_id"))


# Scans


def scan(name: str, key: str, columns: str):
    def run(spark, sf_dir):
        return table(spark, sf_dir, name).selectExpr(*columns.split(", "))

    query(f"SELECT {columns} FROM {name}", f"scan_{name}")(run)


for _t, _c in {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_name, n_regionkey", "customer": "c_custkey, c_name, c_nationkey, c_acctbal, c_mktsegment", "supplier": "s_suppkey, s_name, s_nationkey, s_acctbal",
    "part": "p_partkey, p_name, p_brand, p_type, p_size, p_retailprice", "orders": "o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority",
    "lineitem": "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_shipdate", "events": "event_id, ts, user_id, event_type, value, props", "documents": "doc_id, text, lang, source, n_chars",
    "labels": "doc_id, quality, toxic", "benchmark": "item_id, text", "pages": "page_id, url, html", "conversations": "conv_id, turn, role, text",
}.items():
    scan(_t, "", _c)


@query("SELECT vec_id, label, len(embedding)::INT AS n FROM embeddings")
def scan_embeddings(spark, sf_dir):
    return table(spark, sf_dir, "embeddings").select("vec_id", "label", F.size("embedding").alias("n"))


@query("SELECT event_id AS doc_id FROM events WHERE event_type = 'click'")
def source_generator(spark, sf_dir):
    """Messages of the Python data source, as many as there are events, keep the events' numbers of clicks."""
    from twigsieve.sources.generator import MessageSource

    ship_package(spark)
    spark.dataSource.register(MessageSource)
    e = table(spark, sf_dir, "events").where("event_type = 'click'").select("event_id")
    made_ = spark.read.format("tree_messages").option("rows", table(spark, sf_dir, "events").count()).load()
    return xml.shred(made_).join(e, F.col("doc_id") == F.col("event_id")).select("doc_id")


from twigsieve.plans import dynamic, surface  # noqa: E402, F401 - they register their queries
