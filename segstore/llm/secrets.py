"""Secret scans: wide candidate patterns, then a random forest that removes false findings.

Candidates are values of 6 or more non-space characters assigned after a telling word (``FOR``), passwords of addresses such as
user:password@host, private keys of several lines, dotted tokens, and runs of 16 or more key-like characters with a digit
(a run ends at ``=``, ``:``, quotes and ``/``, but for base64 with slashes in it; a name that is assigned to is no run).  Each is
described by its length, changes between character classes, share covered by dictionary words, the path of the text and the
words next to it.  A random forest trained on labelled findings gives the probability of a real secret; ``training_findings``
makes such a labelled table by rule (any table with the columns candidate, before, path, label can be passed instead).

DataFrame functions and the JVM's own random forest only: one pass of one pattern marks all candidates of a text, and the marked
text is cut at the marks, so the cost grows with the text and not with text times candidates.  Null and empty texts
have no candidates.  Every occurrence is judged on the words before it; a candidate is kept if any of its occurrences is, as
one row of the text with the count of all occurrences and the place of the first one kept.  Any length is scanned whole.
Rows are told apart by number: null and repeated keys lose and mix nothing, and every repeated row has its own findings.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Stages, bounded

#: Dictionary words that names and placeholders are made of.
WORDS = (
    "access account action address admin alpha array backup base beta build cache change class client code column command common config connection content control "
    "count current data database date default delete demo description device document domain download dummy email enable error event example factory field file filter "
    "folder format function group handler header height home host image index input instance internal item label language length library list local login manager "
    "master memory message method model module name network node number object option order output package page parameter parent password path placeholder platform "
    "point policy port position process product project property provider public query random read record reference release remote report request resource response "
    "result return role root sample schema score script search section select server service session setting simple size source start state status step storage "
    "stream string style system table target task template test text time title total type update upload user value variable vector version view width window write your"
).split()
#: Words next to a candidate that speak for and against a secret.
FOR = "token|secret|passw|passwd|pwd|api[ _-]?key|apikey|access[ _-]?key|auth|bearer|credential|private"
AGAINST = "sha[0-9]*|commit|hash|checksum|uuid|guid|md5|digest|revision|integrity|etag|order|invoice|phone|tel|isbn|build|trace"
TEST_PATH = "test|example|sample|fixture|mock|docs?/|demo|spec"
#: A name that holds a telling word, assigned to; it ends where the value starts.
NAMED = rf"(?i:{FOR.replace('auth|', 'auth(?!or|)')})[A-Za-z0-9_-]{{0,20}}[\"']?\s{{0,8}}(?:=>|:=|=|:|(?i:\bis\b))\s{{0,8}}"
#: A value of 6 or more characters, quoted or bare, after such a name.
ASSIGNED = rf"((?=[A-Pa-pS-Ts-t]){NAMED}[\"']?)((?<=\")[^\s\"]{{6,}}+|(?<=')[^\s']{{6,}}+|(?<![\"'])[^\s\"'&][^\s\"'&]{{4,}}[^\s\"'&,;:.)\]}}>])"
#: The password of an address with a user: user:password@host, with or without a scheme.
USERINFO = r"((?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,200}+:)([^\s/:@\"'<>]{4,}+)(?=@[A-Za-z0-9\[])"
#: Runs are only looked at from their start on, so that a long one is read once.
PRIVATE_KEY = r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----[^-]{16,20000}+-----END [A-Z ]{0,40}PRIVATE KEY-----"
DOTTED = r"(?<![A-Za-z0-9_\-.])(?=[A-Za-z_\-]*+[0-9])[A-Za-z0-9_\-]{16,}+(?:\.[A-Za-z0-9_\-]{6,}+){1,4}"
BASE64 = r"(?<![A-Za-z0-9+/=.:_\-])(?=[a-z0-9+/]*+[A-Z])(?=[A-Z0-9+/]*+[a-z])(?=[A-Za-z+/]*+[0-9])[A-Za-z0-9+/]{32,}+(?![_\-])={0,2}+"
PLAIN = rf"(?<![A-Za-z0-9+_\-])(?=[A-Za-z0-9+_\-]{{16}})(?=[A-Za-z+_\-]*+[0-9])(?![A-Za-z0-9+_\-]{{0,60}}?{NAMED})[A-Za-z0-9+_\-]{{16,}}+(?:={{1,2}}+(?![A-Za-z0-9\"'=])|(?!=))"
CANDIDATE = f"{ASSIGNED}|{USERINFO}|({PRIVATE_KEY}|{DOTTED}|{BASE64}|{PLAIN})"
#: Set around every candidate by the pass; where they stand in a text already, they count as spaces.
OPEN, CLOSE = "\x01", "\x02"
#: Characters before a candidate that its features look at.
BEFORE = 40
FEATURES = ("length", "transitions", "digits", "uppers", "distinct", "dictionary", "hex", "word_for", "word_against", "assigned", "quoted", "test_path", "slashes", "named", "userinfo", "signs", "private_key")


def features(candidate: Column, before: Column, path: Column) -> dict[str, Column]:
    n = F.length(candidate).cast("double")
    left = lambda pattern: F.length(F.regexp_replace(candidate, pattern, ""))
    shape = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace(candidate, "[a-z]+", "a"), "[A-Z]+", "A"), "[0-9]+", "9"), "[+/_=-]+", "s")
    flag = lambda c: F.coalesce(c, F.lit(False)).cast("double")
    near = F.lower(F.coalesce(before, F.lit("")))
    return {
        "length": n,
        "transitions": (F.length(shape) - 1) / n,
        "digits": (n - left("[0-9]")) / n,
        "uppers": (n - left("[A-Z]")) / n,
        "distinct": F.size(F.array_distinct(F.split(candidate, ""))) / F.least(n, F.lit(40.0)),
        "dictionary": 1 - F.length(F.regexp_replace(F.lower(candidate), "|".join(sorted(WORDS, key=len, reverse=True)), "")) / n,
        "hex": flag(candidate.rlike("^[0-9a-f]+$") | candidate.rlike("^[0-9A-F]+$")),
        "word_for": flag(near.rlike(rf"(?:{FOR})[\"' ]*(?:=|:|is|:=|=>)?[\"' ]*$")),
        "word_against": flag(near.rlike(rf"\b(?:{AGAINST})[\"' ]*(?:=|:|is|#|no\.?)?[\"' ]*$")),
        "assigned": flag(near.rlike("(?:=|:|=>)[\"' ]*$")),
        "quoted": flag(near.rlike("[\"']$")),
        "test_path": flag(F.lower(F.coalesce(path, F.lit(""))).rlike(TEST_PATH)),
        "slashes": (n - left("/")) / n,
        "named": flag(near.rlike(NAMED + "[\"']?$")),
        "userinfo": F.when(near.rlike("://[^/\\s:@]*:$"), 2.0).when(near.rlike("(?:mail|mailto|contact|from|to|cc|sip|xmpp|author):$"), -1.0).when(near.rlike("[a-z0-9._%+-]:$"), 1.0).otherwise(0.0),
        "private_key": candidate.startswith("-----BEGIN").cast("double"),
        "signs": (n - left("[^A-Za-z0-9+/_=-]")) / n,
    }


def training_findings(spark: SparkSession, n: int = 4_000) -> DataFrame:
    """A labelled table by rule: keys of several kinds behind telling words (1); digests, numbers, names, addresses
    of files and placeholders in other places (0).  Short passwords, letters alone and values with other signs behind telling words or a user (1); words, code and
    placeholders behind telling words, and mail addresses (0).  Private keys and dotted tokens anywhere (1); dotted names (0)."""
    h = lambda k: F.abs(F.xxhash64(F.col("id"), F.lit(k)))
    pick = lambda k, *xs: F.element_at(F.split(F.lit("\x1f".join(xs)), "\x1f"), (h(k) % len(xs) + 1).cast("int"))
    hexes = F.sha2(F.concat(F.lit("x"), F.col("id")), 256)
    b64 = F.regexp_replace(F.base64(F.unhex(F.sha2(F.concat(F.lit("y"), F.col("id")), 512))), "[+/=]", "")
    size = (20 + h(1) % 30).cast("int")
    name = F.concat(pick(2, *WORDS), F.lit("_"), pick(3, *WORDS), F.lit("-"), pick(4, *WORDS), F.lit("/"), (h(5) % 1000).cast("string"), pick(14, *WORDS))
    digits = F.substring(F.regexp_replace(F.concat(h(6).cast("string"), h(7).cast("string")), "-", ""), 1, 16)
    kind = F.col("id") % 20
    letters = F.regexp_replace(b64, "[0-9]", "")
    year = (h(20) % 9990 + 10).cast("string")
    secret = (
        F.when(kind == 0, F.substring(hexes, 1, 40)).when(kind == 1, F.substring(hexes, 1, 32)).when(kind == 2, F.expr("substring(b, 1, s)"))
        .when(kind == 10, F.concat(pick(21, *WORDS), year, pick(22, "", "!", "#", "$"))).when(kind == 11, F.substring(letters, 1, 8)).when(kind == 12, F.concat(F.initcap(F.translate(pick(23, *WORDS), "aeos", "@3o$")), pick(24, ".", "-", "_", "!"), year))
        .when(kind == 13, F.expr("substring(b, 1, 8 + s % 8)")).when(kind == 14, F.concat(F.expr("substring(b, 1, 4 + s % 5)"), F.when(h(25) % 3 == 2, year).otherwise(pick(25, "", "!"))))
        .when(kind == 17, F.concat(F.lit("-----BEGIN "), pick(40, "RSA ", "EC ", ""), F.lit("PRIVATE KEY-----\n"), b64, F.lit("\n-----END PRIVATE KEY-----")))
        .when(kind == 18, F.concat(F.lit("eyJ"), F.substring(b64, 1, 20), F.lit("."), F.substring(b64, 20, 24), F.lit("."), F.substring(b64, 44, 30)))
        .when(kind == 3, F.concat(F.lit("AKIA"), F.upper(F.substring(b64, 1, 16)))).when(kind == 4, F.concat(F.lit("ghp_"), F.substring(b64, 1, 36)))
    )
    plain = (
        F.when(kind == 5, F.substring(hexes, 1, 40)).when(kind == 6, digits).when(kind == 7, name)
        .when(kind == 8, F.concat(F.substring(hexes, 1, 8), F.lit("-"), F.substring(hexes, 9, 4), F.lit("-"), F.substring(hexes, 13, 4), F.lit("-"), F.substring(hexes, 17, 4), F.lit("-"), F.substring(hexes, 21, 12)))
        .when(kind == 15, F.when(h(26) % 3 == 0, pick(27, *WORDS)).when(h(26) % 3 == 1, F.concat(pick(27, *WORDS), pick(28, ".", "_", ""), pick(29, *WORDS), pick(30, "", "()", ",")))
              .otherwise(pick(31, "required", "optional", "changeme", "<password>", "${PASSWORD}", "********", "xxxxxxxx", "undefined", "os.environ", "string,", "process.env.TOKEN", "get_token()", "null,", "important", "needed", "redacted", "<secret>")))
        .when(kind == 19, F.concat(pick(41, *WORDS), F.lit("_"), pick(42, *WORDS), F.lit("-"), (h(43) % 100).cast("string"), F.lit("_"), pick(44, *WORDS), F.lit("."), pick(45, *WORDS), pick(46, "", "_", "-"), pick(47, *WORDS)))
        .when(kind == 16, F.concat(pick(32, *WORDS), pick(33, "", ".", "_"), pick(34, *WORDS, "12", "7")))
        .when(kind == 9, F.concat(F.lit("your_"), pick(8, *WORDS), F.lit("_"), pick(9, "token", "key", "secret", "password"), F.lit("_"), (h(10) % 100).cast("string"), F.lit("_here")))
    )
    telling = F.concat(pick(11, "token", "secret", "api_key", "password", "access key", "auth", "client_secret", "private"), pick(12, " = \"", "=", ": ", ": \"", " = '", " "))
    other = F.concat(pick(13, "commit", "sha256", "uuid", "order", "the", "and", "path", "file", "checksum", "see", "phone", "id"), pick(12, " = \"", "=", ": ", " ", " ", " "))
    made = spark.range(n).withColumns({"b": b64, "s": size})
    assigned = F.concat(pick(11, "token", "secret", "api_key", "password", "pwd", "auth", "client_secret", "db_password"), pick(35, " = \"", "=", ": ", ": \"", " = '", " := ", " is "))
    user = F.concat(pick(36, "://", "https://", "postgres://", " ", ""), pick(37, *WORDS), F.lit(":"))
    before = F.when(kind.isin(17, 18), F.when(h(48) % 2 == 0, telling).otherwise(other)).when(kind < 5, telling).when(kind == 9, telling).when(kind.between(10, 13) | (kind == 15), assigned).when(kind == 14, user)
    before = before.when(kind == 16, F.concat(pick(38, "mailto", "email", "e-mail", "contact", "from", "cc"), F.lit(":"))).otherwise(other)
    path = F.when(h(15) % 7 == 0, pick(16, "tests/data", "docs/example", "spec/mock")).otherwise(pick(17, "src0", "app/main", "conf/prod", "web"))
    label = (((kind < 5) | kind.between(10, 14) | kind.isin(17, 18)) & ~((h(15) % 7 == 0) & (h(18) % 3 == 0))).cast("double")  # some findings under test paths were labelled harmless
    return made.select(F.coalesce(secret, plain).alias("candidate"), before.alias("before"), path.alias("path"), label.alias("label"))


def train(findings: DataFrame, trees: int = 20, depth: int = 7, seed: int = 11) -> RandomForestClassificationModel:
    f = features(F.col("candidate"), F.col("before"), F.col("path"))
    rows = findings.select("label", *[c.alias(k) for k, c in f.items()])
    rows = VectorAssembler(inputCols=list(FEATURES), outputCol="features").transform(rows).select("label", "features").coalesce(1).persist()
    model = RandomForestClassifier(numTrees=trees, maxDepth=depth, seed=seed, minInstancesPerNode=3).fit(rows)
    rows.unpersist()
    return model


def _before(lengths: str, block: int = 256) -> Column:
    """Sums of all entries before each entry of an array, block by block: no array is copied once for each entry."""
    blocks = F.transform(F.sequence(F.lit(0), F.floor((F.size(lengths) - 1) / block).cast("int")), lambda b: F.slice(lengths, b * block + 1, F.lit(block)))
    add = lambda all_, n: F.concat(all_, F.array(F.element_at(all_, -1) + n))
    start = F.array(F.lit(0).cast("long"))
    totals = F.aggregate(blocks, start, lambda all_, b: add(all_, F.aggregate(b, F.lit(0).cast("long"), lambda x, y: x + y)))
    return F.flatten(F.zip_with(blocks, F.slice(totals, F.lit(1), F.size(totals) - 1), lambda b, t: F.slice(F.aggregate(b, F.array(t), add), F.lit(1), F.size(b))))


def candidates(docs: DataFrame, text: str = "text", key: str = "doc_id", path: str | None = "source") -> DataFrame:
    """(row (number of the text's row), key, candidate, at (1-based place), before, path) of every occurrence."""
    source = F.col(f"`{path}`").cast("string") if path else F.lit(None).cast("string")
    marked = F.regexp_replace(F.translate(F.col(f"`{text}`"), OPEN + CLOSE, "  "), F.lit(CANDIDATE), F.lit(f"$1$3{OPEN}$2$4$5{CLOSE}"))
    some = docs.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{key}`").alias("k"), marked.alias("m"), source.alias("path")).where(F.contains("m", F.lit(OPEN)))
    once = lambda c: F.explode(F.array(c))  # noqa: E731  a step that the optimizer does not fold into what uses it
    cut = some.select("row", "k", "path", once(F.split("m", OPEN)).alias("pieces"))
    sized = cut.select("*", once(F.transform("pieces", lambda p, i: (F.length(p) - (i > 0).cast("int")).cast("long"))).alias("lengths"))
    placed = sized.select("row", "k", "path", "pieces", once(_before("lengths")).alias("starts"))
    # piece i > 0 is candidate i, a mark and the text up to the next candidate
    piece = lambda i: F.translate(F.coalesce(F.get("pieces", i), F.lit("")), CLOSE, "")
    last = F.size("pieces") - 1
    made = F.transform(
        F.sequence(F.lit(1), last),
        lambda i: F.struct(
            F.substring_index(F.get("pieces", i), CLOSE, 1).alias("candidate"), (F.get("starts", i) + 1).alias("at"), F.substring(F.concat(piece(i - 3), piece(i - 2), piece(i - 1)), -BEFORE, BEFORE).alias("before")
        ),
    )
    each = placed.select("row", "k", "path", F.explode(made).alias("c"))
    return each.select("row", F.col("k").alias(key), F.col("c.candidate").alias("candidate"), F.col("c.at").alias("at"), F.col("c.before").alias("before"), "path")


def _kept(docs: DataFrame, text: str, key: str, path: str | None, findings: DataFrame | None, threshold: float) -> DataFrame:
    """(row, k, candidate, at, n, probability)."""
    model = train(findings if findings is not None else training_findings(docs.sparkSession))
    c = candidates(docs, text, key, path)
    f = features(F.col("candidate"), F.col("before"), F.col("path"))
    rows = VectorAssembler(inputCols=list(FEATURES), outputCol="features").transform(c.select("row", F.col(f"`{key}`").alias("k"), "candidate", "at", *[x.alias(k) for k, x in f.items()]))
    scored = model.transform(rows).withColumn("p", F.get(vector_to_array("probability"), F.lit(1)))
    kept = F.col("p") >= threshold
    each = scored.groupBy("row", "k", "candidate").agg(F.min(F.when(kept, F.col("at"))).alias("at"), F.count(F.lit(1)).cast("int").alias("n"), F.max("p").alias("probability"))
    return each.where("at is not null")


def scan(docs: DataFrame, text: str = "text", key: str = "doc_id", path: str | None = "source", findings: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """(key, candidate, at, n, probability) of every finding the forest keeps."""
    return _kept(docs, text, key, path, findings, threshold).select(F.col("k").alias(key), "candidate", "at", "n", "probability")


def masked(found: DataFrame, key: str = "doc_id") -> DataFrame:
    """Findings without the secrets: length, first two characters and a digest."""
    return found.select(key, "at", "n", F.length("candidate").alias("length"), F.substring("candidate", 1, 2).alias("head"), F.sha2("candidate", 256).alias("digest"), F.round("probability", 6).alias("probability"))


def redacted(docs: DataFrame, text: str = "text", key: str = "doc_id", path: str | None = "source", mark: str = "<secret>", length: str | None = None, findings: DataFrame | None = None, threshold: float = 0.5) -> DataFrame:
    """``docs`` with every kept finding in ``text`` replaced by ``mark``; other columns and rows stay, but for ``length``, the column
    that holds the text's characters, where one is named."""
    stages = Stages(docs.sparkSession, "secrets")
    numbered = stages.put(docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.monotonically_increasing_id().alias("number")))
    of = lambda c: F.col("doc").getField(c)
    found = _kept(numbered.select("number", of(text).alias("t"), (of(path) if path else F.lit(None)).alias("path")), "t", "number", "path", findings, threshold)
    listed = stages.put(found.groupBy(F.col("k").alias("number")).agg(F.array_sort(F.collect_set("candidate"), lambda a, b: F.length(b) - F.length(a)).alias("found")))
    joined = numbered.join(bounded(listed)[0], "number", "left")  # the texts stay where they are while the findings are few
    # a short value is replaced where it stands alone, not inside other words
    alone = lambda c: F.concat(F.lit(r"(?<![\p{L}\p{N}])\Q"), F.replace(c, F.lit("\\E"), F.lit("\\E\\\\E\\Q")), F.lit(r"\E(?![\p{L}\p{N}])"))
    put = lambda t, c: F.when(F.length(c) >= 16, F.replace(t, c, F.lit(mark))).otherwise(F.regexp_replace(t, alone(c), F.lit(mark)))
    clean = F.when(F.col("found").isNull(), of(text)).otherwise(F.aggregate("found", of(text), put))
    once = joined.select("doc", "found", F.explode(F.array(clean)).alias("clean"))

    def column(c: str) -> Column:
        if c == text:
            return F.col("clean").alias(c)
        if c == length:
            kind = docs.schema[c].dataType
            return F.when(F.col("found").isNull(), of(c)).otherwise(F.length("clean").cast(kind)).alias(c)
        return of(c).alias(c)

    return once.select(*[column(c) for c in docs.columns])
