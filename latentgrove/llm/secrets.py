"""Secret scans: candidate strings, rated by a random forest.

Candidates are long runs of key characters that hold a letter and a digit,
values assigned to secret-like names in any case (quoted or not, up to white
space or a quote), passwords in the user part of an address, and private-key
blocks, each matched whole, whatever its length. A cheap gate tells which texts
can hold any; only they meet the patterns. A candidate's features are length,
character-class transitions, dictionary coverage, path signs and the words
around. The forest is trained on labelled findings, drawn from a rule with a
fixed seed or given by the user, and throws out false positives (hashes of
commits, identifiers, paths, placeholders, plain words, code). All of it is
DataFrame expressions and Spark's own forest.

Defined results: null and empty texts have no candidates; repeated rows have
their own findings; an empty table gives no row; extra columns pass through
``redact``, and through ``candidates`` and ``scan`` unless their names are those
of a finding (start, value, before, after, score, label): these are replaced.
"""

from __future__ import annotations

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .text import text_of

#: Column types that have no place in a key.
_MAPS = (T.MapType, T.VariantType)

_RUN = r"A-Za-z0-9+/_\-"
# Names of secrets, alone or within a longer name; short ones only at its begin.
NAMES = r"(?i:password|passwd|passphrase|secret|token|credentials?|api[_\-]?key|access[_\-]?key|private[_\-]?key)|(?<![A-Za-z])(?i:pass|pwd|authorization|auth)"
#: What may stand between such a name and the sign of assignment.
_TAIL = r"(?:[_.\-][A-Za-z0-9_]{0,16}|[A-Z0-9][A-Za-z0-9]{0,16}|s)?[\"'`\]]{0,2}\s{0,2}"
_NAMED = rf"[:=](?<=(?:{NAMES}){_TAIL}[:=])"
# Candidate patterns: private keys, assigned values, passwords in addresses, runs that hold a digit and a letter.
PRIVATE = r"-----BEGIN [A-Z ]*PRIVATE KEY-----(?:[^-]++|-(?!----END [A-Z ]*PRIVATE KEY-----))*+-----END [A-Z ]*PRIVATE KEY-----"
_OPEN = r"[=>]?\s{0,2}[\"'`]?(?:(?i:bearer|basic)\s{1,2})?"
ASSIGNED = rf"{_NAMED}{_OPEN}[^\s\"'`]{{8,}}+"
_USER = r"://[^\s/:@\"'`]{1,64}+:"
ADDRESS = rf"{_USER}[^\s/@\"'`]{{4,}}+(?=@)"
RUN = rf"(?<![{_RUN}])(?=[A-Za-z+/_\-]*+[0-9])(?=[0-9+/_\-]*+[A-Za-z])[{_RUN}]{{16,}}+(?:={{1,2}}(?![^\s.,;:)\]}}\"'`]))?"
CANDIDATE = f"{PRIVATE}|{ASSIGNED}|{ADDRESS}|{RUN}"
#: What of a match stands before the value.
LEAD = rf"^(?:[:=]{_OPEN}|{_USER})"

# Words that speak for a secret nearby, and against it.
FOR_WORDS = "token secret password passwd pwd apikey api_key api-key access_key auth authorization bearer credential private"
AGAINST_WORDS = "commit sha sha1 sha256 md5 checksum digest hash revision uuid guid id etag example sample dummy test build version serial isbn"
# Words of identifiers, file names and placeholders.
DICTIONARY = "example sample dummy placeholder change your here insert test demo user name file data path home usr local lib bin src main index page item list view model config setting default value field column table class method function object module package version build release update create delete read write open close start stop begin end first last next prev new old get set put post image video audio text html json xml http https www com org net the and for with this that from key token secret password"

FEATURES = ["length", "transitions", "digits", "capitals", "distinct", "dictionary", "hexadecimal", "separators", "symbols", "brackets", "slashes", "dotted", "assigned", "quoted", "for_words", "against_words"]
#: Trees, depth and labelled findings of the default forest.
TREES, DEPTH, LABELLED = 30, 7, 6000


def _share(c: Column, pattern: str) -> Column:
    return F.length(F.regexp_replace(c, pattern, "")) / F.greatest(F.length(c), F.lit(1))


def features(value: Column, before: Column, after: Column) -> list[Column]:
    kinds = F.regexp_replace(F.regexp_replace(F.regexp_replace(value, "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "0")
    low = F.lower(value)
    near = F.lower(before)
    words = lambda w: rf"(?<![a-z0-9])(?:{'|'.join(sorted(w.split(), key=len, reverse=True))})(?![a-z0-9])"
    out = {
        "length": F.least(F.length(value), F.lit(200)),
        "transitions": F.length(F.regexp_replace(kinds, r"(.)\1+", "$1")) / F.length(value),
        "digits": _share(value, "[^0-9]"),
        "capitals": _share(value, "[^A-Z]"),
        "distinct": F.size(F.array_distinct(F.split(value, ""))) / F.least(F.length(value), F.lit(64)),
        "dictionary": 1 - _share(low, "|".join(sorted((w for w in DICTIONARY.split() if len(w) > 2), key=len, reverse=True))),
        "hexadecimal": F.when(value.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$"), 1.0).otherwise(0.0),
        "separators": _share(value, "[^_-]"),
        "symbols": _share(value, "[A-Za-z0-9+/_=-]"),
        "brackets": F.when(value.rlike(r"[()\[\]{}<>$*]"), 1.0).otherwise(0.0),
        "slashes": F.length(F.regexp_replace(value, "[^/]", "")),
        "dotted": F.when(F.right(before, F.lit(1)).isin("/", ".", "\\", "@", "#") | F.left(after, F.lit(1)).isin("/", ".", "@"), 1.0).otherwise(0.0),
        "assigned": F.when(before.rlike(rf"[:=]{_OPEN}$"), 1.0).otherwise(0.0),
        "quoted": F.when(F.right(before, F.lit(1)).isin('"', "'", "`") & F.left(after, F.lit(1)).isin('"', "'", "`"), 1.0).otherwise(0.0),
        "for_words": F.least(F.regexp_count(near, F.lit(words(FOR_WORDS))), F.lit(3)),
        "against_words": F.least(F.regexp_count(near, F.lit(words(AGAINST_WORDS))), F.lit(3)),
    }
    return [out[k].cast("double").alias(k) for k in FEATURES]


def gate(text: Column) -> Column:
    """Whether a text can hold a candidate: false for every text without one."""
    t = text_of(text)
    return F.contains(t, F.lit("-----BEGIN ")) | t.rlike(_NAMED) | (F.contains(t, F.lit("://")) & F.contains(t, F.lit("@"))) | t.rlike(RUN)


def candidates(docs: DataFrame, text: str = "text") -> DataFrame:
    """One row per candidate: the columns of ``docs`` but the text, start (from 0, in code points), value, before, after."""
    keep = [c for c in docs.columns if c not in (text, "start", "value", "before", "after", "score", "label")]
    d = docs.filter(gate(F.col(text))).select(*keep, text_of(text).alias("__t")).withColumn("__hits", F.regexp_extract_all("__t", F.lit(CANDIDATE), F.lit(0)))
    d = d.withColumn("__gaps", F.when(F.size("__hits") > 0, F.split("__t", CANDIDATE, -1))).drop("__t")
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast("array<struct<start:bigint,value:string,before:string,after:string>>").alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.length(x["gap"])
        lead = F.length(x["hit"]) - F.length(x["value"])
        before = F.right(F.concat(F.right(x["gap"], F.lit(48)), F.substring(x["hit"], F.lit(1), lead)), F.lit(48))
        one = F.struct((start + lead).alias("start"), x["value"].alias("value"), before.alias("before"), F.left(x["next"], F.lit(24)).alias("after"))
        return F.struct((start + F.length(x["hit"])).alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

    trio = F.transform("__hits", lambda h, i: F.struct(h.alias("hit"), F.regexp_replace(h, F.lit(LEAD), F.lit("")).alias("value"), F.get("__gaps", i).alias("gap"), F.get("__gaps", i + 1).alias("next")))
    d = d.withColumn("__found", F.when(F.size("__hits") > 0, F.aggregate(trio, zero, step, lambda acc: acc["out"]))).drop("__hits", "__gaps")
    return d.select(*keep, F.explode_outer("__found").alias("__f")).filter(F.col("__f").isNotNull()).select(*keep, "__f.start", "__f.value", "__f.before", "__f.after")


def labelled_findings(spark: SparkSession, n: int = LABELLED, seed: int = 7) -> DataFrame:
    """(value, before, after, label double): findings by a rule, half of them secrets, the same for the same seed."""
    i = F.col("id")
    h = lambda k: F.sha2(F.concat_ws(":", F.lit(seed), i, F.lit(k)), 256)
    number = lambda k, m: F.pmod(F.xxhash64(F.lit(seed), i, F.lit(k)), F.lit(m)).cast("int")
    pick = lambda k, items: F.element_at(F.array(*[F.lit(x) for x in items]), number(k, len(items)) + 1)
    base62 = lambda k: F.regexp_replace(F.base64(F.unhex(h(k))), "[+/=]", "")
    lists = {k: v.split() for k, v in (("words", DICTIONARY), ("for", FOR_WORDS), ("against", AGAINST_WORDS))}
    ident = lambda k, sep: F.concat_ws(sep, *[pick(f"{k}{j}", lists["words"]) for j in range(4)])
    size = 20 + number("size", 24)
    word = lambda k: pick(k, [w for w in lists["words"] if len(w) > 3])
    word_like = F.concat(F.initcap(word("m")), F.left(base62("n2"), F.lit(2)), pick("o", ["!", "&", "#", "$", "-", "_", "."]), F.left(F.regexp_replace(h("r"), "[a-f]", ""), F.lit(2)), F.left(base62("s"), F.lit(3)))
    secrets = [
        F.left(h("a"), F.lit(40)),
        F.left(h("a"), F.lit(32)),
        F.left(base62("b"), size),
        F.concat(F.lit("AKIA"), F.upper(F.left(F.regexp_replace(F.base64(F.unhex(h("c"))), "[+/=0189]", ""), F.lit(16)))),
        F.concat(F.lit("ghp_"), F.left(base62("d"), F.lit(36))),
        F.concat(pick("p", ["sk_live_", "xoxb-", "key-", "pk_"]), F.left(base62("e"), F.lit(24))),
        F.concat(base62("f1"), base62("f2"), base62("f3")),
        F.concat(F.lit("eyJ"), F.left(base62("g1"), F.lit(20)), F.lit("."), base62("g2"), F.lit("."), base62("g3")),
        F.when(number("low", 2) == 0, F.lower(word_like)).otherwise(word_like),
        F.concat(F.lower(word("w1")), number("dg", 9000).cast("string"), F.lower(word("w2"))),
    ]
    code = ["os.environ[", "self.password,", "config.secret_key", "getToken();", "process.env.TOKEN", "${PASSWORD}", "********", "<your-token>", "request.headers.get(", "undefined", "required", "None,None", "input_token", "args.api_key,", "{{secret}}", "password"]
    noises = [
        F.left(h("a"), F.lit(40)),
        F.concat_ws("-", F.substring(h("f"), 1, 8), F.substring(h("f"), 9, 4), F.substring(h("f"), 13, 4), F.substring(h("f"), 17, 4), F.substring(h("f"), 21, 12)),
        F.concat(ident("i", "_"), number("n", 100).cast("string")),
        F.concat(ident("j", "/"), number("n", 100).cast("string")),
        F.concat(ident("k", "-"), F.lit("-"), number("y", 30) + 2000),
        F.concat(pick("q", ["your_token_here_", "changeme_", "example_key_", "xxxxxxxxxxxx"]), number("n", 10000).cast("string")),
        h("g"),
        F.concat(word("l1"), pick("l3", ["", "_", "-", " "]), word("l2"), pick("l4", ["", ",", ".", ";"])),
        pick("c", code),
    ]
    kind, dull = number("kind", len(secrets)), number("kind2", len(noises))
    secret, noise = F.element_at(F.array(*secrets), kind + 1), F.element_at(F.array(*noises), dull + 1)
    noise = F.when(dull == 7, F.replace(noise, F.lit(" "), F.lit(""))).otherwise(noise)
    filler = F.concat_ws(" ", *[pick(f"t{j}", ["the", "of", "und", "de", "value", "is", "with", "la", "line", "read"]) for j in range(3)])
    name, other = pick("w", lists["for"]), pick("v", lists["against"])
    name = F.when(number("case", 3) == 0, F.upper(name)).otherwise(name)
    quote = pick("u", ['"', "'", "", ""])
    assign = pick("z", [" = ", "=", ": ", ":", '": ', " := "])
    # what looks like a word is known for a password by its place only
    yes = F.concat(filler, F.lit(" "), F.when((number("bare", 8) == 0) & (kind < 7), F.lit("")).otherwise(F.concat(name, assign)), quote)
    told = dull.isin(5, 7, 8)
    no = F.concat(filler, F.lit(" "), F.when(dull.isin(0, 6), F.concat(other, pick("x", [" ", ": ", " = "]))).when(told, F.concat(name, assign, quote)).otherwise(pick("x2", ["", other, "/", "."])))
    pos = i % 2 == 0
    out = spark.range(n).select(F.when(pos, secret).otherwise(noise).alias("value"), F.when(pos, yes).otherwise(no).alias("before"), F.when(pos, F.concat(quote, F.lit(" and"))).otherwise(pick("x3", [" and", ".html", "/", "", "."])).alias("after"), F.when(pos, 1.0).otherwise(0.0).alias("label"))
    return out.filter(F.length("value") >= 8)


def _vector(df: DataFrame) -> DataFrame:
    d = df.select("*", *[c.alias(f"__{n}") for n, c in zip(FEATURES, features(F.col("value"), F.col("before"), F.col("after")), strict=True)])
    out = VectorAssembler(inputCols=[f"__{n}" for n in FEATURES], outputCol="__x", handleInvalid="keep").transform(d)
    return out.drop(*[f"__{n}" for n in FEATURES])


def train(findings: DataFrame, trees: int = TREES, depth: int = DEPTH, seed: int = 11) -> RandomForestClassificationModel:
    """A forest from labelled findings (value, before, after, label)."""
    rf = RandomForestClassifier(featuresCol="__x", labelCol="label", probabilityCol="__p", predictionCol="__y", rawPredictionCol="__r", numTrees=trees, maxDepth=depth, seed=seed, maxBins=64)
    return rf.fit(_vector(findings).select("__x", "label"))


def scan(docs: DataFrame, text: str = "text", model: RandomForestClassificationModel | None = None) -> DataFrame:
    """Candidates with score (0 to 1)."""
    model = model or train(labelled_findings(docs.sparkSession).coalesce(1))
    rated = model.transform(_vector(candidates(docs, text)))
    sure = F.col("value").startswith("-----BEGIN ")
    return rated.withColumn("score", F.when(sure, 1.0).otherwise(F.round(F.element_at(vector_to_array("__p"), 2), 6))).drop("__x", "__p", "__y", "__r")


def redact(docs: DataFrame, least: float = 0.5, mark: str = "[secret]", text: str = "text", model: RandomForestClassificationModel | None = None) -> DataFrame:
    """Documents with each secret replaced by a mark; other columns and texts stay as they are."""
    key = F.struct(*[F.col(c) for c in docs.columns if c != text and not isinstance(docs.schema[c].dataType, _MAPS)], F.xxhash64(F.col(text)).alias("__h"), F.length(text).alias("__n"))
    # only texts that may hold a candidate move; the others stay where they are
    may = F.coalesce(gate(F.col(text)), F.lit(False))
    keyed = docs.filter(may).withColumn("__key", F.sha2(F.to_json(key, {"ignoreNullFields": "false"}), 256))
    found = scan(keyed.select("__key", F.col(text).alias("__text")), "__text", model).filter(F.col("score") >= least)
    spans = found.groupBy(F.col("__key").alias("__k")).agg(F.array_sort(F.collect_set(F.struct("start", F.length("value").alias("n")))).alias("__spans"))
    joined = keyed.join(spans, F.col("__key") == F.col("__k"), "left")
    zero = F.struct(F.lit(0).cast("long").alias("at"), F.lit("").alias("out"))
    cut = lambda a, b: F.substring(F.col(text), (a + 1).cast("int"), (b - a).cast("int"))
    step = lambda acc, s: F.struct((s["start"] + s["n"]).alias("at"), F.concat(acc["out"], cut(acc["at"], s["start"]), F.lit(mark)).alias("out"))
    done = F.aggregate("__spans", zero, step, lambda acc: F.concat(acc["out"], cut(acc["at"], F.length(text).cast("long"))))
    cleaned = joined.withColumn(text, F.when(F.col("__spans").isNull(), F.col(text)).otherwise(done)).select(*docs.columns)
    return docs.filter(~may).unionByName(cleaned)
