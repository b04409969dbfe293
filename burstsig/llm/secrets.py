"""Secret scans with a forest against false positives (operator 5, native).

Everything here is DataFrame and SQL functions: candidates by regular expressions,
features by string functions, and a random forest of the JVM's ML library.  The
forest is trained from labelled findings; ``labelled_findings`` makes a stated set
of them from public formats, and any table of that shape may take its place.
"""

from __future__ import annotations

from pyspark.ml import PipelineModel
from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import stash, text_or_empty

# Words that name a secret, and characters of values and of dense tokens.
NAMES = "secret|token|passwd|password|pwd|api[_-]?key|access[_-]?key|auth[_-]?key|private[_-]?key|client[_-]?secret|credential"
ASSIGNED = rf"""(?i:{NAMES})[A-Za-z0-9_-]{{0,30}}["']?[ \t]{{0,3}}(?::=|=>|[:=])[ \t]{{0,3}}["'`]?"""
VALUE = r"""[^\s"'`<>,;(){}\[\]|]{8,}+"""
DENSE = r"(?<![A-Za-z0-9_+/=.@-])[A-Za-z0-9_+/=-]{20,}+|(?<=[.])[A-Za-z0-9_+=-]{20,}+"
BLOCK = r"-----BEGIN [A-Z ]*PRIVATE KEY-----[^-]*+-----END [A-Z ]*PRIVATE KEY-----"
#: Three dotted parts that begin like an encoded object, and a dense last part of an address.
DOTTED = r"\beyJ[A-Za-z0-9_-]{5,}+\.[A-Za-z0-9_-]{5,}+(?:\.[A-Za-z0-9_-]*+)?"
SEGMENT = r"(?<=/)[A-Za-z0-9_-]{20,}+(?![/.])"
CANDIDATE = f"{BLOCK}|{DOTTED}|{ASSIGNED}{VALUE}|{SEGMENT}|{DENSE}"

#: Words that secrets rarely hold, longest first so that a longer word is taken whole.
DICTIONARY = (
    "authentication placeholder undefined background production development configuration description parameter reference controller component container "
    "password username application development example document changeme function database template question internal external response redacted "
    "request service connect default license version package library account address message project content control "
    "sample secret access public string client server number object system update insert select create delete module "
    "token value class image video audio theme style label field table index build debug local cache users admin login valid proxy route "
    "test your name path file data user http html json node name main this that with from here code item list info true null none key api env dev www com org xxx"
).split()
NEAR_SECRET = f"(?i)({NAMES}|key|auth|bearer|login)"
NEAR_DIGEST = r"(?i)(?<![a-z])(commit|revision|sha-?\d*|md5|checksum|digest|etag|integrity|uuid|guid|hash|build|version|order|invoice|isbn|serial)"
NEAR_SAMPLE = r"(?i)(?<![a-z])(example|sample|dummy|fake|placeholder|test|your|changeme|xxxx|redacted|todo|\*\*\*)"
SAMPLE_PATH = r"(?i)(test|spec|example|sample|fixture|mock|docs?[/_.]|readme)"
CONFIG_PATH = r"(?i)(\.env|\.pem|\.key|\.cfg|\.conf|\.ini|\.ya?ml|\.tf|\.properties|secret|config|deploy)"


def _share(value: Column, pattern: str) -> Column:
    return F.regexp_count(value, F.lit(pattern)) / F.length(value)


def features() -> dict[str, Column]:
    """Features of a finding with columns value, left, right, path (none null, value not empty)."""
    v, low = F.col("value"), F.lower("value")
    distinct = F.array_distinct(F.split(v, ""))
    size = F.length(v)
    entropy = F.aggregate(distinct, F.lit(0.0), lambda s, c: s - (lambda p: p * F.log2(p))((size - F.length(F.replace(v, c, F.lit("")))) / size))
    flag = lambda c: c.cast("double")
    return {
        "length": F.log2(F.length(v) + 1),
        "digits": _share(v, "[0-9]"),
        "upper": _share(v, "[A-Z]"),
        "lower": _share(v, "[a-z]"),
        "marks": _share(v, "[^A-Za-z0-9]"),
        "changes": _share(v, "(?<=[a-z])(?=[A-Z0-9])|(?<=[A-Z])(?=[0-9])|(?<=[0-9])(?=[A-Za-z])|(?<=[A-Z])(?=[a-z])"),
        "sounded": _share(low, "[aeiou][bcdfghjklmnpqrstvwxyz]"),
        "distinct": F.size(distinct) / size,
        "entropy": entropy,
        "covered": 1 - F.length(F.regexp_replace(low, "|".join(DICTIONARY), "")) / F.length(v),
        "hex": flag(v.rlike("^[0-9a-fA-F]+$")),
        "number": flag(v.rlike("^[0-9+-]+$")),
        "uuid": flag(v.rlike("^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$")),
        "steps": flag(v.rlike(r"(.)\1{3}|0123|1234|abcd|ABCD")),
        "slashes": _share(v, "[/]"),
        "known": flag(v.rlike("^(AKIA|ASIA|ghp_|gho_|ghs_|github_pat_|sk_live_|rk_live_|xox[bpas]-|AIza|eyJ|glpat-|-----BEGIN)")),
        "named": flag(F.col("left").rlike(NEAR_SECRET)),
        "assigned": flag(F.col("left").rlike(r"""[:=][ \t]{0,3}["'`]?$""")),
        "quoted": flag(F.col("left").rlike("""["'`]$""")),
        "digest": flag(F.col("left").rlike(NEAR_DIGEST)),
        "sample": flag(F.concat("left", v, "right").rlike(NEAR_SAMPLE)),
        "address": flag(F.col("left").rlike(r"(?i)(://\S*|www\.\S*|/)$") | F.col("right").rlike(r"^(@|\.[a-z]{2,4}\b|\()")),
        "sample_path": flag(F.col("path").rlike(SAMPLE_PATH)),
        "config_path": flag(F.col("path").rlike(CONFIG_PATH)),
    }


def _with_features(findings: DataFrame) -> DataFrame:
    return findings.withColumns({f"_{k}": F.coalesce(c.cast("double"), F.lit(0.0)) for k, c in features().items()})


# --- labelled findings and the forest -----------------------------------------------------


def labelled_findings(spark: SparkSession, n: int = 4000) -> DataFrame:
    """``value, left, right, path, label`` made from public formats: even rows are secrets, odd rows look like one.

    All draws are digests of the row number, so the table is the same everywhere.
    """
    i = F.col("id")
    digest = lambda salt: F.sha2(F.concat(F.lit(salt), i.cast("string")), 512)
    pick = lambda salt, k: F.pmod(F.xxhash64(F.lit(salt), i), F.lit(k)).cast("int")
    choose = lambda salt, *xs: F.element_at(F.array(*[F.lit(x) for x in xs]), pick(salt, len(xs)) + 1)
    hexes = F.substring(digest("h"), 1, 40)
    dense = F.regexp_replace(F.base64(F.unhex(digest("b"))), "[+/=]", "")
    upper = F.upper(F.translate(dense, "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
    name = choose("n", "token", "api_key", "apiKey", "secret", "password", "client_secret", "access_key", "AUTH_TOKEN", "TOKEN", "SECRET_KEY", "passwd", "private_key")
    before = F.concat(choose("w", "", "export ", "the ", "set ", "und ", "la ", "const ", "with "), name, choose("e", " = \"", "=\"", ": \"", "=", ": ", " := '", " = ", ": '"))
    join = choose("j", "_", "-", "", "/")
    ends = choose("d9", "config", "value", "handler", "service", "manager", "2", "v1", "2024")
    words = F.concat(choose("d0", *DICTIONARY[0::7]), join, choose("d1", *DICTIONARY[1::7]), join, choose("d2", *DICTIONARY[2::7]), join, ends)
    url = F.concat(choose("u0", "https://hooks.", "http://", "https://api.", "curl https://"), choose("u1", "host.com", "service.io", "example.org", "team.net"), choose("u2", "/services/", "/hook/", "/v1/", "/"), F.upper(F.substring(digest("t"), 1, 9)), F.lit("/"))
    part = lambda salt, n: F.substring(F.regexp_replace(F.base64(F.unhex(digest(salt))), "[+/=]", ""), 1, n)
    secret = (
        F.when(pick("k", 10) == 8, F.struct(F.concat(F.lit("eyJ"), part("j0", 20), F.lit("."), part("j1", 60), F.lit("."), part("j2", 43)).alias("value"), choose("l", "Authorization: Bearer ", "jwt ", "", "token=").alias("left")))
        .when(pick("k", 10) == 9, F.struct(F.substring(dense, 1, 24).alias("value"), url.alias("left")))
        .when(pick("k", 8) == 0, F.struct(hexes.alias("value"), before.alias("left")))
        .when(pick("k", 8) == 1, F.struct(F.substring(dense, 1, 24 + 8).alias("value"), before.alias("left")))
        .when(pick("k", 8) == 2, F.struct(F.concat(F.lit("AKIA"), F.substring(upper, 1, 16)).alias("value"), choose("l", "", "key ", "AWS id: ", "und ").alias("left")))
        .when(pick("k", 8) == 3, F.struct(F.concat(choose("p", "ghp_", "glpat-", "sk_live_", "xoxb-", "AIza"), F.substring(dense, 1, 36)).alias("value"), choose("l", "", "use ", "Bearer ", "with ").alias("left")))
        .when(pick("k", 8) == 4, F.struct(F.concat(F.substring(dense, 1, 9), choose("s", "!", "#", "$", "_"), F.substring(digest("x"), 1, 4)).alias("value"), before.alias("left")))
        .when(pick("k", 8) == 5, F.struct(F.upper(hexes).alias("value"), F.upper(before).alias("left")))
        .when(pick("k", 8) == 6, F.struct(F.concat(F.lit("eyJ"), dense).alias("value"), F.concat(before, choose("y", "", "Bearer ")).alias("left")))
        .otherwise(F.struct(F.concat(F.lit("-----BEGIN PRIVATE KEY-----\n"), F.base64(F.unhex(digest("r"))), F.lit("\n-----END PRIVATE KEY-----")).alias("value"), choose("l", "", "key:\n").alias("left")))
    )
    other = (
        F.when(pick("k2", 10) == 9, F.struct(F.concat(words, F.lit("-2"), pick("y", 10).cast("string")).alias("value"), F.concat(choose("u0", "https://www.", "http://", "see https://"), choose("u1", "host.com", "service.io", "example.org"), choose("u2", "/blog/", "/docs/", "/", "/wiki/")).alias("left")))
        .when(pick("k", 9) == 0, F.struct(hexes.alias("value"), choose("g", "commit ", "sha1: ", "revision ", "checksum=", "md5 ", "etag: \"").alias("left")))
        .when(pick("k", 9) == 1, F.struct(F.concat_ws("-", F.substring(hexes, 1, 8), F.substring(hexes, 9, 4), F.substring(hexes, 13, 4), F.substring(hexes, 17, 4), F.substring(hexes, 21, 12)).alias("value"), choose("g", "uuid ", "id=", "guid: ", "").alias("left")))
        .when(pick("k", 9) == 2, F.struct(choose("v", "your_api_key_here", "xxxxxxxxxxxxxxxxxxxx", "changeme123", "<your-token>", "EXAMPLE_TOKEN_12345", "sample_secret_value_1", "placeholder_password", "000000000000000000000", "test_token_1234567890").alias("value"), before.alias("left")))
        .when(pick("k", 9) == 3, F.struct(F.concat(words, F.lit("_1")).alias("value"), choose("l", "", "see ", "call ", "import ").alias("left")))
        .when(pick("k", 9) == 4, F.struct(F.concat(F.lit("/"), F.regexp_replace(words, "[-_]", "/"), F.lit("/2024/index")).alias("value"), choose("l", "https:", "path ", "open ").alias("left")))
        .when(pick("k", 9) == 5, F.struct(F.concat(F.lit("4"), F.translate(F.substring(digest("c"), 1, 22), "abcdef", "012345")).alias("value"), choose("l", "order ", "", "card ", "call ").alias("left")))
        .when(pick("k", 9) == 6, F.struct(words.alias("value"), before.alias("left")))
        .when(pick("k", 9) == 7, F.struct(F.concat(choose("o", "os.environ", "process.env.", "config.get", "settings."), words).alias("value"), before.alias("left")))
        .otherwise(F.struct(F.concat(words, F.substring(F.translate(digest("m"), "abcdef", "012345"), 1, 4)).alias("value"), choose("l", "", "mail ", "user ", "class ").alias("left")))
    )
    row = F.when(i % 2 == 0, secret).otherwise(other)
    path = choose("f", "src0", "src5", "app/main.py", "deploy/prod.env", "config/app.yaml", "tests/test_auth.py", "docs/readme.md", "src12")
    # half of the paths of look-alikes are tests and documents
    path = F.when((i % 2 == 1) & (pick("pp", 2) == 0), choose("fp", "tests/fixtures/keys.txt", "docs/example.md", "spec/sample.yml")).otherwise(path)
    return spark.range(0, n, 1, 4).select(row["value"].alias("value"), row["left"].alias("left"), choose("rr", "", "\"", " ", "\" with", "'").alias("right"), path.alias("path"), (1 - i % 2).cast("double").alias("label"))


def train_forest(labelled: DataFrame, *, trees: int = 24, depth: int = 7, seed: int = 5) -> PipelineModel:
    """A random forest over the features of labelled findings (``value, left, right, path, label``; nulls read as empty)."""
    clean = labelled.select(*[F.coalesce(F.col(c), F.lit("")).alias(c) for c in ("value", "left", "right", "path")], F.col("label").cast("double").alias("label")).where("value <> '' and label is not null")
    rows = _with_features(clean)
    lay = VectorAssembler(inputCols=[f"_{k}" for k in features()], outputCol="_features")
    forest = RandomForestClassifier(featuresCol="_features", labelCol="label", probabilityCol="_probability", rawPredictionCol="_raw", predictionCol="_prediction", numTrees=trees, maxDepth=depth, maxBins=64, seed=seed)
    return PipelineModel([lay, forest.fit(lay.transform(rows).select("_features", "label"))])


# --- scanning --------------------------------------------------------------------------------


def _source(docs: DataFrame, id_col: str, text_col: str, path_col: str | None) -> DataFrame:
    path = F.coalesce(F.col(path_col).cast("string"), F.lit("")) if path_col else F.lit("")
    return docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text"), path.alias("path"), F.monotonically_increasing_id().alias("row")).where(F.col("text").rlike(CANDIDATE))


def _candidates(source: DataFrame) -> DataFrame:
    """``row, id, start, value, left, right, path`` of every candidate of ``row, id, text, path``, whose texts hold one."""
    parts, found = F.split("text", CANDIDATE, -1), F.regexp_extract_all("text", F.lit(CANDIDATE), 0)
    cut = source.select("row", "id", "path", parts.alias("parts"), found.alias("found"))
    each = cut.select(
        "row", "id", "path", F.posexplode(F.arrays_zip(F.col("found").alias("hit"), F.col("parts").alias("before"), F.slice("parts", 2, F.size("parts")).alias("after"))).alias("at", "x")
    ).where("x.hit is not null")
    slim = each.select("row", "id", "path", "at", F.col("x.hit").alias("hit"), F.length("x.before").alias("gap"), F.right("x.before", F.lit(60)).alias("tail"), F.left("x.after", F.lit(40)).alias("right"))
    upto = F.sum(F.col("gap") + F.length("hit")).over(Window.partitionBy("row").orderBy("at"))
    value = F.regexp_replace("hit", f"^{ASSIGNED}", "")
    return (
        slim.select("*", upto.alias("end"), value.alias("value"))
        .where((F.col("value") != "") & ((F.col("value") != F.col("hit")) | F.col("value").rlike("[0-9]")))
        .select("row", "id", (F.col("end") - F.length("value")).alias("start"), "value", F.concat("tail", F.left("hit", F.length("hit") - F.length("value"))).alias("left"), "right", "path")
    )


def candidates(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", path_col: str | None = "source") -> DataFrame:
    """``id, start, value, left, right, path`` of every candidate; start counts code points from 0.

    Only texts that hold a candidate leave the scan's stage.
    """
    return _candidates(_source(docs, id_col, text_col, path_col)).drop("row")


def _judged(found: DataFrame, forest: PipelineModel, least: float) -> DataFrame:
    score = F.round(vector_to_array("_probability")[1], 6)
    return forest.transform(_with_features(found)).withColumn("score", score).withColumn("secret", score >= least)


def scan(docs: DataFrame, forest: PipelineModel, *, least: float = 0.5, id_col: str = "doc_id", text_col: str = "text", path_col: str | None = "source") -> DataFrame:
    """``id, start, length, value, score, secret`` of every candidate.

    ``secret`` marks those whose score reaches ``least``; the rest are the false
    positives that the forest removes.  Null and empty texts hold nothing.  Repeated
    rows repeat their findings.  Null ids and paths are allowed; other columns are
    not read.  An empty table gives no rows.
    """
    judged = _judged(candidates(docs, id_col=id_col, text_col=text_col, path_col=path_col), forest, least)
    return judged.select("id", F.col("start").cast("long").alias("start"), F.length("value").cast("long").alias("length"), "value", "score", "secret")


def mask(docs: DataFrame, forest: PipelineModel, *, least: float = 0.5, by: str = "<SECRET>", id_col: str = "doc_id", text_col: str = "text", path_col: str | None = "source", size_col: str | None = "n_chars") -> DataFrame:
    """All rows of ``docs`` with every confirmed secret of the text replaced by ``by``; ``size_col``, if there, is counted anew for changed rows.

    No row is dropped, and each is judged by its own path.  The rows are stored once,
    apart by whether they hold a candidate, so the expression runs over all texts
    once and texts without a candidate are not exchanged.  Null and empty texts pass
    as they are, repeated rows are masked each, columns may have any names.  An empty
    table gives no rows.
    """
    row = lambda c: F.col("row").getField(c)
    held = F.coalesce(F.col(text_col).rlike(CANDIDATE), F.lit(False))
    stored = stash(docs.select(F.struct(*docs.columns).alias("row"), F.monotonically_increasing_id().alias("number"), held.alias("held")), "held", by="held")
    clean, near = stored.where("not held").select("row"), stored.where("held")
    path = F.coalesce(row(path_col).cast("string"), F.lit("")) if path_col else F.lit("")
    found = _candidates(near.select(F.col("number").alias("row"), row(id_col).cast("long").alias("id"), row(text_col).alias("text"), path.alias("path")))
    spans = (
        _judged(found, forest, least)
        .where("secret")
        .groupBy(F.col("row").alias("number"))
        .agg(F.array_sort(F.collect_list(F.struct(F.col("start").cast("long").alias("start"), F.length("value").cast("long").alias("length")))).alias("spans"))  # spans of one row
    )
    hit = near.join(spans, "number").select("row", "spans")
    text = row(text_col)
    upto = lambda k: F.coalesce(F.get("spans", k)["start"], F.length(text).cast("long"))
    since = lambda k: F.coalesce(F.get("spans", k - 1)["start"] + F.get("spans", k - 1)["length"], F.lit(0).cast("long"))
    pieces = F.transform(F.sequence(F.lit(0), F.size("spans")), lambda k: F.substring(text, (since(k) + 1).cast("int"), (upto(k) - since(k)).cast("int")))
    masked = F.array_join(pieces, by)
    new = [masked.alias(c) if c == text_col else F.length(masked).cast(docs.schema[c].dataType).alias(c) if c == size_col else row(c).alias(c) for c in docs.columns]
    passed = near.join(spans, "number", "left_anti").select("row")
    return clean.unionByName(passed).select("row.*").unionByName(hit.select(*new))
