"""Secret scan: pattern candidates, and a random forest that removes false positives, in Spark expressions only.

Candidates are private-key blocks, what is assigned to a word of secrets (6 or more characters), and unbroken runs of
16 or more key characters with a digit or a change from small to capital letters inside, with further dotted parts.
They are found first; up to three words before each, other candidates among them, are cut from the text that ends
there. Features of a candidate: length, shares of digits, upper and lower case and other characters, changes of
character class, distinct characters, entropy, hexadecimal only, share covered by dictionary words, words of secrets
or of harmless ids before it, whether it is assigned, a private-key block, and words of tests or examples in the path
(the `source` column). The forest's trees become CASE expressions.

It is trained on labelled findings (``labelled_findings``; TRAIN_ROWS bounds them): lines as they stand in settings,
logs, scripts and prose, secrets and harmless look-alikes, put through the same candidate search. Every fourth line's
wording is held out of the training; ``held_out_quality`` gives precision and recall on those.

Secrets are masked where they stand; an equal string that is judged harmless elsewhere stays.

Defined cases: null or empty texts have no candidate; a null source is an empty path; equal secrets in a text count
each; repeated rows are scanned alike; docs' columns stay, columns named like the results are replaced; an empty table
gives no rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ASSIGNED = r"""(?<=[=:]\s{0,2}["'`]?)(?<=(?i:passw(?:or)?d|passwd|pwd|pass(?:phrase)?|secret|token|api_?key|credential)s?["']?\s{0,2}[=:]\s{0,2}["'`]?)[^\s"'`<>,;&]{6,}"""
BLOCK = r"-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----[A-Za-z0-9+/=\s]++-----END [A-Z ]{0,30}PRIVATE KEY-----"
RUN = r"(?<![A-Za-z0-9_+/\-])(?=[A-Za-z_+/\-]*(?:[0-9]|(?<=[a-z])[A-Z]))[A-Za-z0-9_+/\-]{16,}(?:\.[A-Za-z0-9_\-]{8,})*={0,2}"
KEY = f"{BLOCK}|{ASSIGNED}|{RUN}"
BEFORE = r"(?:\S{1,60}\s{1,3}){0,3}(?:\S{0,60}[^A-Za-z0-9_+/\s\-])?"
BEFORE_CHARS, BEFORE_KEYS = 250, 15  # BEFORE takes 3 * 63 + 61 characters, so fewer than 16 keys, at most
MASK = "[REDACTED]"
TREES, DEPTH, TRAIN_ROWS, CUT = 21, 6, 4000, 0.5
# Words looked for in candidates, before them, and in paths.
DICTIONARY = ["example", "sample", "test", "dummy", "placeholder", "changeme", "your", "here", "version", "release", "chapter", "section", "figure", "table", "index", "module", "report", "image", "file", "page", "build", "user", "name", "data", "value", "info", "item", "list", "node", "step", "part", "line", "word", "password", "secret", "token", "required", "invalid", "missing", "none", "null", "true", "false", "empty", "reset", "change"]
SECRET_WORDS = ["key", "token", "secret", "password", "passwd", "pwd", "credential", "auth", "bearer", "apikey", "private", "pass"]
HARMLESS_WORDS = ["sha", "hash", "commit", "digest", "checksum", "md5", "uuid", "guid", "etag", "revision", "build", "isbn", "id"]
PATH_WORDS = ["test", "example", "sample", "mock", "fixture", "doc"]
FEATURES = ["len", "digits", "upper", "lower", "other", "changes", "distinct", "entropy", "hex", "covered", "near_secret", "near_harmless", "assigned", "block", "path"]
# Labelled lines, with the kind of string that stands in them.
SECRETS = [
    ("hex40", "token = \"{}\""), ("hex18", "password={}"), ("aws", "upload with {} to the bucket"), ("aws", "{}"), ("alnum", "export GH_PAT={}"), ("hex32", "x-auth-token: {}"), ("b64", "Authorization: Bearer {}"),
    ("pass", "db.password={}"), ("letters", "client_secret: \"{}\""), ("jwt", "curl -H 'Authorization: {}'"), ("pem", "saved below\n{}\n"), ("sk", "stripe {}"), ("b64", "aws_secret_access_key = {}"), ("pass", "login root pwd: {} on host"),
    ("alnum", "\"apiKey\": \"{}\","), ("hex40", "set the private key {} there"), ("aws", "aws_access_key_id={}"), ("jwt", "session token {} leaked"), ("hex32", "the secret is {} so keep it"), ("letters", "API_KEY={}"),
    ("pass", "passwd: '{}'"), ("sk", "STRIPE_LIVE = '{}'"), ("pem", "key: |\n{}"), ("alnum", "credentials {} for the account"), ("hex18", "and password={} then"), ("b64", "auth = {}"), ("hex40", "HEROKU_TOKEN={}"), ("alnum", "bearer {}"),
]
HARMLESS = [
    ("hex40", "commit {}"), ("digits16", "and {} the"), ("hex32", "md5 {} archive.tar"), ("hex64", "sha256:{}"), ("uuid", "request {} finished"), ("snake", "see {} below"), ("camel", "call {} first"), ("holder", "token = \"{}\""),
    ("holder", "password={}"), ("digits16", "{}"), ("uuid", "id={}"), ("hex40", "etag: \"{}\""), ("snake", "def {}(x):"), ("path", "open {} now"), ("digits20", "order number {}"), ("camel", "class {} extends"),
    ("stamp", "log_{}"), ("hex32", "checksum = {}"), ("holder", "api_key: {}"), ("uuid", "\"guid\": \"{}\""), ("digits16", "paid by {} in"), ("snake", "{}"), ("hex64", "digest {}"), ("path", "{}"),
    ("digits20", "isbn {}"), ("word", "password: {}"), ("stamp", "backup {} done"), ("camel", "the name {} is"), ("hex40", "revision {} of the tree"), ("word", "secret={}"), ("uuid", "uuid {}"), ("path", "from {} import"),
]


def any_word(words: list[str]) -> str:
    return rf"(?i)(?:^|[^a-z])(?:{'|'.join(words)})s?(?:[^a-z]|$)"


def candidates(text: Column, path: Column) -> Column:
    """array<struct<key, gap, before, path>> in order of place, gap being all text since the candidate before; only
    texts that hold a candidate at all are cut."""
    keys = F.regexp_extract_all(text, F.lit(KEY), F.lit(0))
    tail = lambda s: F.when(F.length(s) > BEFORE_CHARS, F.right(s, F.lit(BEFORE_CHARS))).otherwise(s)
    gaps = F.split(text, KEY, -1)  # one more than keys; gap i stands before key i
    none = F.expr("cast(array() as array<struct<key:string,gap:string>>)")
    cut = F.when(text.rlike(KEY), F.zip_with(keys, F.slice(gaps, F.lit(1), F.size(keys)), lambda k, g: F.struct(k.alias("key"), g.alias("gap")))).otherwise(none)

    def of(x: Column, i: Column, places: Column) -> Column:
        near = F.slice(places, F.greatest(i + 1 - BEFORE_KEYS, F.lit(1)), F.least(i, F.lit(BEFORE_KEYS)))
        ahead = tail(F.concat(F.array_join(F.transform(near, lambda y: F.concat(tail(y["gap"]), tail(y["key"]))), ""), tail(x["gap"])))
        return F.struct(x["key"].alias("key"), x["gap"].alias("gap"), F.regexp_extract(ahead, rf"{BEFORE}\z", 0).alias("before"), F.coalesce(path, F.lit("")).alias("path"))

    return F.get(F.transform(F.array(F.coalesce(cut, none)), lambda places: F.transform(places, lambda x, i: of(x, i, places))), F.lit(0))


def features(c: Column) -> Column:
    """struct of FEATURES, all double."""
    key, before = c["key"], c["before"]
    n = F.length(key).cast("double")
    share = lambda pattern: F.length(F.regexp_replace(key, pattern, "")) / n
    chars = F.split(key, "(?!^)")
    entropy = F.aggregate(
        F.transform(F.array_distinct(chars), lambda x: F.size(F.filter(chars, lambda y: y == x)) / n), F.lit(0.0), lambda s, p: s - p * F.log2(p)
    )
    flag = lambda b: b.cast("double")
    got = {
        "len": n, "digits": share("[^0-9]"), "upper": share("[^A-Z]"), "lower": share("[^a-z]"), "other": share("[A-Za-z0-9]"),
        "changes": F.size(F.regexp_extract_all(key, F.lit("[a-z]+|[A-Z]+|[0-9]+|[^A-Za-z0-9]+"), F.lit(0))) / n,
        "distinct": F.size(F.array_distinct(chars)) / n, "entropy": entropy, "hex": flag(key.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")),
        "covered": 1 - F.length(F.regexp_replace(F.lower(key), "|".join(DICTIONARY), "")) / n,
        "near_secret": flag(before.rlike(any_word(SECRET_WORDS))), "near_harmless": flag(before.rlike(any_word(HARMLESS_WORDS))),
        "assigned": flag(before.rlike("[=:]\\s*[\"'`]?\\z")), "block": flag(key.startswith("-----BEGIN")), "path": flag(c["path"].rlike(f"(?i){'|'.join(PATH_WORDS)}")),
    }
    return F.struct(*[got[f].cast("double").alias(f) for f in FEATURES])


def labelled_findings(spark: SparkSession, rows: int = TRAIN_ROWS) -> DataFrame:
    """(c, y, held_out): candidates of the labelled lines, each with a string of its kind made from a number's digests."""
    lines = [(i, kind, line, 1) for i, (kind, line) in enumerate(SECRETS)] + [(i, kind, line, 0) for i, (kind, line) in enumerate(HARMLESS)]
    each = -(-rows // len(lines))
    lines = spark.createDataFrame(lines, "no int, kind string, line string, y int")
    made = spark.range(each).selectExpr("id").crossJoin(F.broadcast(lines)).selectExpr(  # TRAIN_ROWS rows
        "*", "sha2(concat(id, line), 256) AS s", "regexp_replace(base64(unhex(sha2(concat('b', id, line), 512))), '[+/=\\\\r\\\\n]', 'x') AS b", "base64(unhex(sha2(concat('c', id, line), 256))) AS c64",
        f"array({', '.join(repr(w) for w in DICTIONARY[8:33])}) AS words", "cast(pmod(xxhash64(id, line), 1000003) AS int) AS h",
    ).selectExpr("*", "element_at(words, 1 + h % 25) AS w1", "element_at(words, 1 + h % 23) AS w2", "element_at(words, 1 + h % 21) AS w3")
    string = """CASE kind
        WHEN 'hex18' THEN substr(s, 1, 18) WHEN 'hex32' THEN substr(s, 1, 32) WHEN 'hex40' THEN substr(s, 1, 40) WHEN 'hex64' THEN s WHEN 'alnum' THEN substr(b, 1, 24 + h % 20)
        WHEN 'b64' THEN substr(c64, 1, 40) WHEN 'aws' THEN concat('AKIA', upper(substr(b, 1, 16))) WHEN 'sk' THEN concat('sk_live_', substr(b, 1, 24)) WHEN 'pass' THEN concat(substr(b, 1, 4 + h % 5), element_at(array('!', '#', '$', '@'), 1 + h % 4), substr(s, 1, 3))
        WHEN 'letters' THEN translate(substr(b, 1, 24), '0123456789', 'GhJkLmNpQr') WHEN 'jwt' THEN concat('eyJ', substr(b, 1, 17), '.eyJ', substr(b, 20, 30), '.', substr(b, 50, 30))
        WHEN 'pem' THEN concat('-----BEGIN RSA PRIVATE KEY-----\n', c64, '\n', c64, '\n-----END RSA PRIVATE KEY-----') WHEN 'digits16' THEN translate(substr(s, 1, 16), 'abcdef', '123456') WHEN 'digits20' THEN translate(substr(s, 1, 20), 'abcdef', '789012')
        WHEN 'uuid' THEN concat_ws('-', substr(s, 1, 8), substr(s, 9, 4), substr(s, 13, 4), substr(s, 17, 4), substr(s, 21, 12)) WHEN 'snake' THEN concat_ws('_', w1, w2, w3, h % 100) WHEN 'camel' THEN concat(w1, initcap(w2), initcap(w3), initcap(w1))
        WHEN 'path' THEN concat('/', w1, '/', w2, '/', w3, '-', h % 1000) WHEN 'stamp' THEN concat('20', 10 + h % 15, '-0', 1 + h % 9, '-1', h % 10, 'T0', h % 10, '-', 10 + h % 50)
        WHEN 'holder' THEN element_at(array('your-example-key-here-1', 'xxxxxxxxxxxxxxxxxxxx1', 'changeme-placeholder-1', 'example-sample-value-2', '0000000000000000', 'test-dummy-test-dummy-1'), 1 + h % 6)
        ELSE element_at(array('required', 'changeme', 'invalid', 'missing', 'example', 'reset-your-password'), 1 + h % 6) END"""
    paths = "element_at(array('src3', 'app/settings', '', 'web', 'tests/unit', 'docs/example'), 1 + CASE WHEN y = 1 THEN h % 4 + if(h % 19 = 0, 1, 0) ELSE h % 6 END)"
    found = made.selectExpr("y", "no % 4 = 3 AS held_out", f"replace(line, '{{}}', {string}) AS text", f"{paths} AS path")
    return found.select("y", "held_out", F.explode(candidates(F.col("text"), F.col("path"))).alias("c"))


def grow(x: np.ndarray, y: np.ndarray, rng: np.random.Generator, depth: int) -> tuple:
    """A tree: ('leaf', share of secrets) or (feature, threshold, at most, above)."""
    share = float(y.mean())
    if depth == 0 or len(y) < 8 or share in (0.0, 1.0):
        return ("leaf", share)
    best = None
    for f in rng.choice(x.shape[1], 5, replace=False):
        values = np.unique(x[:, f])
        for cut in (values[:-1] + values[1:]) / 2 if len(values) < 24 else np.quantile(x[:, f], np.linspace(0.05, 0.95, 15)):
            low = x[:, f] <= cut
            n = int(low.sum())
            if 0 < n < len(y):
                p, q = y[low].mean(), y[~low].mean()
                gini = n * p * (1 - p) + (len(y) - n) * q * (1 - q)
                if best is None or gini < best[0]:
                    best = (gini, int(f), float(cut), low)
    if best is None:
        return ("leaf", share)
    _, f, cut, low = best
    return (f, cut, grow(x[low], y[low], rng, depth - 1), grow(x[~low], y[~low], rng, depth - 1))


def examples(spark: SparkSession, rows: int = TRAIN_ROWS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Features, labels, held out; TRAIN_ROWS rows, about."""
    got = labelled_findings(spark, rows).select(features(F.col("c")).alias("f"), "y", "held_out").collect()
    got.sort(key=lambda r: (r["y"], r["held_out"], tuple(r["f"])))
    return np.array([list(r["f"]) for r in got]), np.array([r["y"] for r in got], float), np.array([r["held_out"] for r in got], bool)


def train(spark: SparkSession, rows: int = TRAIN_ROWS, seed: int = 3) -> list[tuple]:
    x, y, out = examples(spark, rows)
    x, y, rng = x[~out], y[~out], np.random.default_rng(seed)
    return [grow(x[i], y[i], rng, DEPTH) for i in (rng.integers(0, len(y), len(y)) for _ in range(TREES))]


def vote(tree: tuple, x: np.ndarray) -> float:
    while tree[0] != "leaf":
        tree = tree[2] if x[tree[0]] <= tree[1] else tree[3]
    return tree[1]


def held_out_quality(spark: SparkSession, forest: list[tuple] | None = None, cut: float = CUT) -> tuple[float, float]:
    """Precision and recall on findings whose lines' wordings weren't trained on."""
    forest = forest or train(spark)
    x, y, out = examples(spark)
    said = np.array([np.mean([vote(t, r) for t in forest]) >= cut for r in x[out]])
    return float(y[out][said].mean()), float(said[y[out] == 1].mean())


def as_expression(tree: tuple, f: Column) -> Column:
    if tree[0] == "leaf":
        return F.lit(float(tree[1]))
    return F.when(f[FEATURES[tree[0]]] <= tree[1], as_expression(tree[2], f)).otherwise(as_expression(tree[3], f))


def score(forest: list[tuple], f: Column) -> Column:
    total = F.lit(0.0)
    for t in forest:
        total = total + as_expression(t, f)
    return total / float(len(forest))


def scan(docs: DataFrame, forest: list[tuple] | None = None, cut: float = CUT) -> DataFrame:
    """docs' columns, n_candidates, secrets array<struct<key, before, score>> and redacted, the text without them."""
    forest = forest or train(docs.sparkSession)
    path = F.col("source") if "source" in docs.columns else F.lit("")
    own = docs.select(*[c for c in docs.columns if c not in ("n_candidates", "secrets", "redacted", "found")])
    found = own.withColumn("found", candidates(F.col("text"), path))
    scored = F.transform("found", lambda c: F.struct(c["key"].alias("key"), c["gap"].alias("gap"), c["before"].alias("before"), features(c).alias("f")))
    judged = F.transform(scored, lambda c: F.struct(c["key"].alias("key"), c["gap"].alias("gap"), c["before"].alias("before"), score(forest, c["f"]).alias("score")))
    none = F.expr("cast(array() as array<struct<key:string,gap:string,before:string,score:double>>)")
    out = found.withColumn("found", F.when(F.size("found") > 0, judged).otherwise(none))
    bare = F.transform(F.filter("found", lambda c: c["score"] >= cut), lambda c: F.struct(c["key"].alias("key"), c["before"].alias("before"), c["score"].alias("score")))
    out = out.withColumn("secrets", bare)
    parts = F.transform("found", lambda c: F.concat(c["gap"], F.when(c["score"] >= cut, F.lit(MASK)).otherwise(c["key"])))
    length = F.aggregate("found", F.lit(0), lambda n, c: n + F.length(c["gap"]) + F.length(c["key"]))
    redacted = F.when(F.size("secrets") > 0, F.concat(F.array_join(parts, ""), F.substr(F.col("text"), length + 1))).otherwise(F.col("text"))
    return out.select(*own.columns, F.size("found").cast("long").alias("n_candidates"), "secrets", redacted.alias("redacted"))
