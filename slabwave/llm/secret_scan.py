"""Secret scans with DataFrame functions only: candidates, features, and a random forest that removes false positives."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

KEYWORDS = "password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key|auth|credential|bearer|private"
OTHER_NAMES = "sha\\d*|md5|commit|checksum|digest|uuid|guid|version|rev|hash|id|order|card|number|phone|path|url|integrity"
#: What a keyword is set to must follow its sign and a quote at most, or "bearer" and spaces. The first two lookbehinds
#: say a part of the third and are there to fail fast: hardly a place in prose passes them.
SET_TO = rf"(?<=[:=>\s\"'])(?<=[:=]>?\s{{0,3}}[\"']?|(?i:bearer)\s{{1,3}})(?<=(?i:{KEYWORDS}|key)\w{{0,12}}[\"']?\s{{0,3}}[:=]{{1,2}}>?\s{{0,3}}[\"']?|(?i:bearer)\s{{1,3}})[^\s\"',;]{{8,}}"
#: Beginnings of keys whose kind they tell.
PREFIX = "AKIA|ASIA|AIza|gh[pousr]_|github_pat_|glpat-|[sr]k_(?:live|test)_|xox[abeprs]-|eyJ"
#: A run of 16 key characters with a digit, a change from small to capital or a known beginning; "=" only ends it, so
#: what a name without quotes is set to is a run of its own, and a name right before its value is none.
RUN = rf"(?<![A-Za-z0-9+/_\-])(?=[A-Za-z+/_\-]*+[0-9]|[A-Za-z+/_\-]*?[a-z][A-Z]|{PREFIX})[A-Za-z0-9+/_\-]{{16,}}+={{0,2}}+(?![A-Za-z0-9+/_\-])"
#: Web tokens; runs that nothing continues; what keywords are set to, whole; other runs.
CANDIDATE = rf"(?<![A-Za-z0-9+/_\-])eyJ[A-Za-z0-9_\-]{{8,}}\.[A-Za-z0-9_\-]{{8,}}\.?[A-Za-z0-9_\-]*|{RUN}(?![!#$%^*~@]|\.[A-Za-z0-9_\-]{{8}})|{SET_TO}|{RUN}"
#: Words that people write and random keys don't hold.
WORDS = "test|example|sample|demo|dummy|your|change|placeholder|password|secret|token|value|default|user|admin|name|here|this|that|with|from|data|file|config|index|version|release|public|private|http|json|html|main|util|model|service|client|server|error|message|string|number|xxxx|abc|1234"
FEATURES = ["length", "digits", "uppers", "lowers", "signs", "turns", "distinct", "entropy", "hex", "longest_digits", "dictionary", "test_path", "keyword", "assigned", "other_name", "quoted", "prefix"]


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", path_col: str | None = None) -> DataFrame:
    """(id, start, value, before, after, path) of each candidate of a row's whole text; start counts characters from 0.

    The text between candidates gives their places and, with the candidate
    before, their neighbours (60 characters each side). Narrow: nothing is shuffled.
    """
    path = F.coalesce(F.col(path_col).cast("string"), F.lit("")) if path_col else F.lit("")
    rows = docs.select(F.col(id_col).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_t"), path.alias("path")).where(F.col("_t").rlike(CANDIDATE))
    rows = rows.withColumn("_v", F.regexp_extract_all("_t", F.lit(CANDIDATE), F.lit(0))).withColumn("_s", F.split("_t", CANDIDATE, -1)).drop("_t")
    # starts by a running sum over (gap, value) lengths: one pass, linear in the candidates
    step = F.transform(F.arrays_zip(F.col("_v").alias("v"), F.slice("_s", F.lit(1), F.size("_v")).alias("g")), lambda x: F.struct(F.length(x["g"]).alias("g"), F.length(x["v"]).alias("v")))
    rows = rows.withColumn("_n", step)
    # of two candidates in a row the first may be the other's name
    last = F.concat(F.array(F.lit("")), F.transform(F.slice("_v", F.lit(1), F.size("_v") - 1), lambda v: F.right(v, F.lit(60))))
    before = F.transform(F.arrays_zip(last.alias("v"), F.slice("_s", F.lit(1), F.size("_v")).alias("g")), lambda x: F.right(F.concat(x["v"], F.right(x["g"], F.lit(60))), F.lit(60)))
    one = F.posexplode(F.arrays_zip(F.col("_v").alias("value"), before.alias("before"), F.slice("_s", F.lit(2), F.size("_v")).alias("after"), _starts(F.col("_n")).alias("start"))).alias("_k", "_c")
    return rows.select("_id", "path", one).select(F.col("_id").alias(id_col), F.col("_c.start").cast("long").alias("start"), F.col("_c.value").alias("value"), F.col("_c.before").alias("before"), F.left("_c.after", F.lit(60)).alias("after"), "path")


def _running(lengths: Column) -> Column:
    """Sums of the numbers before each of an array, and of all at the end."""
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array(F.lit(0).cast("long")).alias("out"))
    return F.aggregate(lengths, zero, lambda a, x: F.struct((a["at"] + x).alias("at"), F.concat(a["out"], F.array(a["at"] + x)).alias("out")), lambda a: a["out"])


def _starts(steps: Column, block: int = 512) -> Column:
    """Starts of the values from (gap, value) lengths: running sums within blocks, and over the sums of blocks.

    Each sum copies those before it in its block, so the work grows with the
    candidates and the square of a 512th of them.
    """
    blocks = F.when(F.size(steps) > 0, F.transform(F.sequence(F.lit(0), F.ceil(F.size(steps) / block).cast("int") - 1), lambda k: F.slice(steps, k * block + 1, F.lit(block)))).otherwise(F.slice(F.array(steps), 1, 0))
    both = lambda x: x["g"].cast("long") + x["v"]
    before = _running(F.transform(blocks, lambda part: F.aggregate(part, F.lit(0).cast("long"), lambda a, x: a + both(x))))
    within = F.transform(blocks, lambda part: F.zip_with(part, F.slice(_running(F.transform(part, both)), F.lit(1), F.size(part)), lambda x, at: at + x["g"]))
    return F.flatten(F.zip_with(within, F.slice(before, F.lit(1), F.size(blocks)), lambda part, base: F.transform(part, lambda at: at + base)))


def dictionary(docs: DataFrame, text_col: str = "text", size: int = 5000, letters: int = 4) -> list[str]:
    """The ``size`` words of ``letters`` letters or more that the most documents of the whole table use, ties in the order of words.

    Words are counted over all documents by partial aggregates; the list, whose
    length is a parameter, is what comes to the driver.
    """
    words = docs.select(F.explode(F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce(F.col(text_col), F.lit(""))), F.lit(f"[a-z]{{{letters},}}"), F.lit(0)))).alias("w"))
    top = words.groupBy("w").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "w").limit(size)
    return sorted(r["w"] for r in top.collect())


def features(found: DataFrame, words: Sequence[str] = ()) -> DataFrame:
    """``found`` with FEATURES: length, character transitions, dictionary coverage, path and neighbouring words.

    All are of whole values. Covered is what WORDS match, and each run of
    letters (from a capital on) that is one of ``words``.
    """
    v, n = F.col("value"), F.length("value").cast("double")
    lower, before = F.lower("value"), F.lower("before")
    kinds = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace(v, "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "9"), "[^aA9]", "-")

    def part(pattern: str) -> Column:
        return F.regexp_count(v, F.lit(pattern)) / n

    chars = F.array_distinct(F.split(v, ""))
    share = lambda c: (n - F.length(F.replace(v, c, F.lit("")))) / n
    bare = F.regexp_replace(lower, WORDS, "")
    covered = n - F.length(bare)
    if words:
        # what WORDS leave, its letter runs held against the list
        runs = F.regexp_extract_all(F.regexp_replace(v, "([a-z])([A-Z])", "$1 $2"), F.lit("[A-Za-z]{4,}"), F.lit(0))
        listed = F.split(F.lit(" ".join(words)), " ")  # folded to one constant
        known = F.filter(F.transform(runs, lambda x: F.lower(x)), lambda x: F.array_contains(listed, x))
        covered = F.greatest(covered, F.aggregate(known, F.lit(0), lambda a, x: a + F.length(x)))
    entropy = F.aggregate(F.filter(chars, lambda c: c != ""), F.lit(0.0), lambda a, c: a - share(c) * F.log2(F.greatest(share(c), F.lit(1e-9))))
    flag = lambda c: c.cast("double")
    near = F.regexp_extract(before, r"([^\n]{0,60})$", 1)
    out = {
        "length": F.least(n, F.lit(400.0)), "digits": part("[0-9]"), "uppers": part("[A-Z]"), "lowers": part("[a-z]"), "signs": part("[^A-Za-z0-9]"),
        "turns": F.regexp_count(kinds, F.lit("a(?=[A9-])|A(?=[a9-])|9(?=[aA-])|-(?=[aA9])")) / n,
        "distinct": F.size(F.filter(chars, lambda c: c != "")) / n, "entropy": entropy, "hex": flag(v.rlike("^[0-9a-f]+$|^[0-9A-F]+$")),
        "longest_digits": F.aggregate(F.regexp_extract_all(v, F.lit("[0-9]+"), F.lit(0)), F.lit(0), lambda a, x: F.greatest(a, F.length(x))) / n,
        "dictionary": covered / n,
        "test_path": flag(F.lower("path").rlike("test|example|sample|fixture|mock|spec|doc")),
        "keyword": flag(near.rlike(rf"({KEYWORDS})\W*$|({KEYWORDS})\w*\W{{1,6}}$")), "assigned": flag(before.rlike(r"[:=]\s{0,3}[\"'`]?$")),
        "other_name": flag(near.rlike(rf"\b({OTHER_NAMES})\W{{1,6}}$")), "quoted": flag(before.rlike("[\"'`]$")), "prefix": flag(v.rlike(f"^({PREFIX})")),
    }
    return found.withColumns({k: F.coalesce(x.cast("double"), F.lit(0.0)) for k, x in out.items()})


def labelled_findings(spark: SparkSession, rows: int = 6000) -> DataFrame:
    """(value, before, after, path, label): findings with known labels, made from hashes of row numbers, so always the same.

    Half are secrets: random hexadecimal, base64 and prefixed keys, web tokens
    and passwords set to names that say so or sent as bearers; of those whose
    beginning tells their kind half have no name. The others are what scans report falsely: card and order
    numbers, digests of commits and files, UUIDs, placeholders, joined words,
    paths and base64 of prose.
    """
    k = F.col("id")
    h = F.sha2(F.concat(F.lit("finding"), k.cast("string")), 512)
    pick = lambda salt, n: F.pmod(F.xxhash64(F.lit(salt), k), F.lit(n))
    of = lambda salt, items: F.element_at(F.array(*[F.lit(x) for x in items]), (pick(salt, len(items)) + 1).cast("int"))
    b64 = F.translate(F.base64(F.unhex(h)), "\n\r", "")
    digits = F.translate(h, "abcdef", "271828")
    word = of(11, ["configuration", "example", "placeholder", "service", "password", "release", "message", "index", "user"])
    word2 = of(12, ["value", "default", "client", "changeme", "your", "server", "test", "model", "string"])
    name = of(13, ["token", "secret", "password", "api_key", "access_key", "auth_token", "TOKEN", "client_secret", "private_key", "API_KEY", "S3_SECRET_ACCESS_KEY", "credentials", "auth"])
    sign = of(14, [" = \"", "=\"", ": \"", "=", ": ", " = '"])
    prose = of(15, ["and then the ", "value of ", "in this file ", "as we said, ", ") { ", "\n", ""])
    sent = of(24, ["Authorization: Bearer ", "authorization: bearer ", "'Bearer ", "-H \"Authorization: Bearer "])
    alone = of(25, ["", "\n", "with ", "see ", "use ", "the key is ", "- ", "\"", "'", "("])
    letters = F.translate(b64, "0123456789+/=", "QdGmTkZbWxHfR")
    secret_kind = pick(16, 11)
    secret = F.element_at(F.array(F.substring(h, 1, 40), F.upper(F.substring(h, 1, 40)), F.substring(h, 1, 32), F.substring(h, 3, 64), F.substring(b64, 1, 40), F.concat(F.lit("AKIA"), F.upper(F.translate(F.substring(b64, 1, 16), "+/=", "QZX"))), F.concat(F.lit("ghp_"), F.translate(F.substring(b64, 5, 36), "+/=", "abc")), F.concat(F.lit("sk_live_"), F.translate(F.substring(b64, 9, 24), "+/=", "xyz")), F.concat(F.lit("eyJ"), F.substring(letters, 1, 30), F.lit("."), F.substring(letters, 31, 40), F.lit("."), F.substring(h, 1, 30)), F.substring(letters, 1, 32), F.concat(F.substring(letters, 1, 6), F.lit("$"), F.substring(b64, 9, 8), F.lit("!"))), (secret_kind + 1).cast("int"))
    noun = lambda salt: of(salt, ["window", "account", "session", "button", "render", "update", "select", "open", "list", "of", "all", "by", "create", "resize", "parser", "network", "buffer", "payment", "handle", "listener"])
    fake = F.element_at(
        F.array(F.substring(digits, 1, 16), F.substring(h, 1, 40), F.substring(h, 1, 64), F.concat_ws("-", *[F.substring(h, a, n) for a, n in ((1, 8), (9, 4), (13, 4), (17, 4), (21, 12))]), F.concat(F.lit("your_"), word, F.lit("_here_123")), F.concat_ws("_", word, word2, F.substring(digits, 1, 2)), F.concat(F.lit("src/"), word, F.lit("/"), word2, F.substring(digits, 1, 1)), F.concat(F.lit("xxxxxxxxxxxxxxxx"), F.substring(digits, 1, 2)), F.substring(digits, 1, 19), F.concat(word, word2, F.lit("1234")), F.concat(F.lit("ghp_xxxxxxxxxxxxxxxx"), F.substring(digits, 1, 2)), F.concat(F.lit("sk_test_"), word, F.lit("_"), word2), F.concat(word, F.initcap(word2), F.lit("Handler")), F.concat(noun(28), F.initcap(noun(29)), F.initcap(noun(30)), F.initcap(noun(31))), F.concat(F.initcap(noun(32)), F.initcap(noun(33)), F.initcap(word2))),
        (pick(17, 15) + 1).cast("int"),
    )
    plain = of(18, ["commit ", "sha1: ", "md5 ", "id=", "card ", "order number ", "see ", "uuid: \"", "path: ", "with ", "\n", "integrity=\""])
    fake_kind = pick(17, 15)
    set_to = fake_kind.isin(4, 5, 7, 9, 10, 11) & (pick(19, 2) == 0)  # placeholders stand where secrets do
    yes = pick(20, 2) == 0
    known = yes & secret_kind.isin(5, 6, 7, 8)
    return spark.range(0, rows, 1, 1).select(
        F.when(yes, secret).otherwise(fake).alias("value"),
        F.concat(prose, F.when(known & (pick(26, 2) == 0), alone).when(yes & (pick(27, 5) == 0), sent).when(yes | set_to, F.concat(name, sign)).otherwise(plain)).alias("before"),
        of(21, ["\"", "'", "\n", " and", ",", ")"]).alias("after"),
        F.when(yes, of(22, ["app/settings.py", "deploy/env.sh", "src0", "web.config", ""])).otherwise(of(23, ["tests/fixture.py", "docs/example.md", "src0", "package-lock.json", ""])).alias("path"),
        yes.cast("double").alias("label"),
    )


def train(labelled: DataFrame, trees: int = 20, depth: int = 7, seed: int = 7, words: Sequence[str] = ()) -> RandomForestClassificationModel:
    """A forest from labelled findings (value, before, after, path, label); the same rows in one partition give the same forest."""
    rows = VectorAssembler(inputCols=FEATURES, outputCol="x").transform(features(labelled, words)).select("x", F.col("label").cast("double"))
    return RandomForestClassifier(featuresCol="x", labelCol="label", numTrees=trees, maxDepth=depth, seed=seed).fit(rows)


def scan(docs: DataFrame, model: RandomForestClassificationModel, id_col: str = "doc_id", text_col: str = "text", path_col: str | None = None, limit: float = 0.5, words: Sequence[str] = ()) -> DataFrame:
    """(id, start, length, value, score, secret) of every candidate; secret when the forest's score is ``limit`` or more.

    ``words`` are those that the forest was trained with, see dictionary(). Very
    long texts and values are read whole. A null text has no candidates; repeated rows give theirs again; null ids
    pass through; an empty table gives no rows; other columns are ignored.
    """
    rows = VectorAssembler(inputCols=FEATURES, outputCol="x").transform(features(candidates(docs, id_col, text_col, path_col), words))
    rows = model.transform(rows.select(id_col, "start", "value", "x"))
    score = F.round(vector_to_array("probability")[1], 9)
    return rows.select(id_col, "start", F.length("value").cast("long").alias("length"), "value", score.alias("score"), (score >= limit).alias("secret"))
