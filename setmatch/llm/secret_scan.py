"""Secret scans: a wide net of candidates and a random forest that takes the false positives out; DataFrame functions only.

Candidates are all unbroken runs of 12 key characters or more, and those of 6 or more right behind a name that tells of
a secret and a colon or equals sign, where they may also hold other signs than a key does; dashes, underscores, dots and
equals signs in front are stripped. A finding is described by its length, shares of character classes, transitions between
classes, distinct characters, dictionary coverage (the share of its characters in runs of letters that are words of a
vocabulary, ``words``, or hold known parts of words), path signs and neighbouring words.
The forest is trained on labelled findings: a table of context, candidate and label that the caller gives, or a
seeded recipe of issued-key formats, random tokens and passwords behind their usual names against ids, hashes of
content, card and phone numbers, paths, versions, dates and long plain words. :func:`measure` gives its precision and recall
on findings that it was not trained on.

Defined cases: null and empty texts have no findings; every occurrence is a finding of its own, in order of position;
rows that repeat a doc_id are scanned on their own; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
from dataclasses import dataclass

from pyspark.ml.classification import RandomForestClassificationModel, RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words that name a secret, and words that name something else (fixed values).
TELLING = "password passwd pwd secret token authtoken api_key apikey api-key key auth authorization bearer credential credentials private access_key"
HARMLESS = "commit sha sha1 sha256 md5 checksum digest hash uuid guid version build path file url http https image id example placeholder card phone"
KEY = r"[A-Za-z0-9+/_=\-.]"
#: A candidate (fixed value): a whole run of key characters, its leading punctuation left out; short ones only where they are named.
NAMED = rf"(?<=(?i:{TELLING.replace(' ', '|')})[\"']?\s{{0,2}}[:=]\s{{0,2}}[\"']?)"
SIGNED = rf"{KEY}*+[!@#$%^&*?~]"  # a value with other signs than a key's
#: A candidate (fixed value): a whole run of key characters, its leading punctuation left out; where they are named, short ones and ones with other signs too.
CANDIDATE = (
    rf"(?:(?<!{KEY})(?!(?i:{TELLING.replace(' ', '|')})[=:]{SIGNED}[^\s\"'<>])[_=\-.]*+|(?<==))"
    rf"([A-Za-z0-9+/]{KEY}{{11,}}+(?![!@#$%^&*?~][^\s\"'<>])|(?={SIGNED}){NAMED}[^\s\"'<>]{{6,}}+|[A-Za-z0-9+/]{KEY}{{11,}}+|(?=[A-Za-z0-9+/]{KEY}{{5}}){NAMED}[A-Za-z0-9+/]{KEY}{{5,10}}+)"
)
PLAIN = "the and ing ion ent tion ment ver for with that this from data file user name list item test main index config example value number string"


@dataclass(frozen=True)
class ForestSpec:
    trees: int = 24
    depth: int = 7
    examples: int = 6_000
    seed: int = 3
    least: float = 0.5  # forest vote from which a finding counts as a secret


def runs(value: Column, pattern: str) -> Column:
    return F.regexp_count(value, F.lit(pattern)).cast("double")


def share(value: Column, chars: str) -> Column:
    return F.length(F.regexp_replace(value, f"[^{chars}]", "")) / F.length(value)


def word_list(path: str, least: int = 4) -> list[str]:
    """The lower-case words of a public vocabulary (base64 tokens with ranks) that stand behind a space; a file of fixed size."""
    with open(path, "rb") as f:
        tokens = [base64.b64decode(line.split()[0]) for line in f if line.strip()]
    return sorted({t[1:].decode() for t in tokens if t[:1] == b" " and len(t) > least and t[1:].isalpha() and t[1:].islower() and t.isascii()})


def word_share(value: Column, words: list[str]) -> Column:
    """The share of a value's characters in runs of letters that are words; a capital begins a run."""
    if not words:
        return F.lit(0.0)
    runs = F.transform(F.regexp_extract_all(value, F.lit("([A-Z]?[a-z]{3,}|[A-Z]{4,})"), F.lit(1)), F.lower)
    return F.aggregate(F.filter(runs, lambda x: x.isin(words)), F.lit(0), lambda n, x: n + F.length(x)) / F.length(value)


def features(value: Column, before: Column, after: Column, words: list[str]) -> dict[str, Column]:
    low, near = F.lower(value), F.lower(before)
    word = lambda words: "(?:^|[^a-z])(?:" + "|".join(words.split()) + r")[\"']?\s*(?:[:=]\s*)?[\"']?\s*$"
    own = lambda words: "(?:^|[^a-z])(?:" + "|".join(words.split()) + r")[=:]"
    return {
        "length": F.length(value).cast("double"),
        "upper": share(value, "A-Z"),
        "lower": share(value, "a-z"),
        "digit": share(value, "0-9"),
        "hex": share(value, "0-9a-f"),
        "to_digit": runs(value, "[A-Za-z](?=[0-9])") / F.length(value),
        "from_digit": runs(value, "[0-9](?=[A-Za-z])") / F.length(value),
        "case_turns": runs(value, "[a-z](?=[A-Z])") / F.length(value),
        "breaks": runs(value, r"[-_.]") / F.length(value),
        "distinct": F.size(F.array_distinct(F.split(value, ""))) / F.length(value),
        "repeats": runs(value, r"(.)\1") / F.length(value),
        "longest_lower": F.coalesce(F.array_max(F.transform(F.regexp_extract_all(value, F.lit("([a-z]+)"), F.lit(1)), F.length)), F.lit(0)).cast("double"),
        "covered": 1 - F.length(F.regexp_replace(low, "|".join(sorted(PLAIN.split(), key=len, reverse=True)), "")) / F.length(value),
        "words": word_share(value, words),
        "syllables": runs(low, "[bcdfghjklmnpqrstvwxz][aeiouy]") / F.length(value),
        "issued": F.regexp_like(value, F.lit(r"(?:^|=)(?:(?:AKIA|ASIA)[A-Z0-9]{16}$|gh[pousr]_[A-Za-z0-9]{36}|npm_[A-Za-z0-9]{36}|xox[bap]-|sk_live_|eyJ)")).cast("double"),
        "path": (F.regexp_like(value, F.lit("/.*/")) | F.regexp_like(near, F.lit(r"[/\\]$"))).cast("double"),
        "dotted": F.regexp_like(value, F.lit(r"\.[a-z]{2,4}(?:$|/)")).cast("double"),
        "named": (F.regexp_like(near, F.lit(word(TELLING))) | F.regexp_like(low, F.lit(own(TELLING)))).cast("double"),
        "harmless": (F.regexp_like(near, F.lit(word(HARMLESS))) | F.regexp_like(low, F.lit(own(HARMLESS)))).cast("double"),
        "quoted": (F.regexp_like(before, F.lit("[\"']$")) & F.regexp_like(after, F.lit("^[\"']"))).cast("double"),
    }


def findings(docs: DataFrame) -> DataFrame:
    """``doc_id, no, value, before, after`` for every candidate, with up to 40 characters of context on either side."""
    text = F.coalesce(F.col("text"), F.lit(""))
    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text")).filter(F.regexp_like("text", F.lit(CANDIDATE)))
    values = found.select("doc_id", F.regexp_extract_all("text", F.lit(CANDIDATE), F.lit(1)).alias("values"), F.split("text", CANDIDATE, -1).alias("gaps"))
    ahead = lambda i: F.concat(F.when(i > 0, F.get("values", i - 1)).otherwise(""), F.get("gaps", i))  # noqa: E731  (the name of a value may be a candidate itself)
    each = values.select("doc_id", F.posexplode(F.transform("values", lambda v, i: F.struct(v.alias("value"), F.right(ahead(i), F.lit(40)).alias("before"), F.left(F.get("gaps", i + 1), F.lit(20)).alias("after")))).alias("no", "f"))
    return each.select("doc_id", "no", "f.*")


def recipe(spark: SparkSession, spec: ForestSpec, begin: int = 0) -> DataFrame:
    """Labelled findings, made from hashes of row numbers from ``begin`` on: ``value, before, after, label``."""
    i = F.col("id")
    draw = lambda salt: F.xxhash64(i, F.lit(salt))
    pick = lambda salt, *values: F.get(F.array(*map(F.lit, values)), F.pmod(draw(salt), F.lit(len(values))).cast("int"))
    long = F.concat(F.sha2(F.concat(i.cast("string"), F.lit("x")), 512), F.sha2(i.cast("string"), 512))
    hexed = lambda n: F.substring(long, 1, n)
    base = lambda n: F.substring(F.regexp_replace(F.base64(F.unhex(long)), r"\s", ""), 1, n)
    plain = F.translate(base(120), "+/=", "xyz")
    words = F.array_join(F.transform(F.sequence(F.lit(1), F.lit(6)), lambda k: F.get(F.array(*map(F.lit, ["tion", "ment", "the", "ver", "ing", "en", "ous", "able", "re", "for", "que", "ung"])), F.pmod(F.xxhash64(i, k), F.lit(12)).cast("int"))), "")
    digits = F.regexp_replace(long, "[^0-9]", "")
    letters = F.regexp_replace(plain, "[^A-Za-z]", "")
    told = pick(28, "password: \"", "passwd: '", "pwd = \"", "secret: ", "token: \"")
    named = pick(21, "password=", "passwd: ", "token = \"", "secret=", "api_key = '", "Authorization: Bearer ", "access_key: ")
    prose = pick(22, "and of the ", "see also ", "der die ", "que el ", "", "was in the\n", "use ")
    other = pick(23, "commit ", "sha256: ", "checksum ", "uuid ", "id=", "version ", "build ", "file ", "https://", "card ")
    kinds = [
        (F.concat(F.lit("AKIA"), F.substring(F.upper(F.translate(plain, "+/=", "")), 1, 16)), prose, 1),
        (F.concat(F.lit("ghp_"), F.substring(plain, 1, 36)), prose, 1),
        (hexed(40), named, 1),
        (base(40), named, 1),
        (F.concat(pick(24, "password=", "token=", "secret=", "pwd="), hexed(18)), prose, 1),
        (F.substring(plain, 1, 24), named, 1),
        (F.concat(F.lit("sk_live_"), F.substring(plain, 1, 24)), prose, 1),
        (F.concat(F.lit("eyJhbGciOiJIUzI1NiJ9.eyJ"), plain, F.lit("."), F.substring(F.reverse(plain), 1, F.pmod(draw(29), F.lit(110)).cast("int") + 10)), pick(30, "Authorization: Bearer ", "", "token = \"", "see "), 1),
        (F.concat(pick(31, "/", "+"), base(39)), named, 1),
        (F.concat(pick(32, "authToken=npm_", "token=ghp_"), F.substring(plain, 1, 36)), prose, 1),
        (F.substring(F.lower(letters), 1, 24), named, 1),
        (F.substring(F.upper(letters), 1, 20), named, 1),
        (F.substring(plain, 1, F.pmod(draw(33), F.lit(5)).cast("int") + 7), told, 1),
        (F.concat(F.substring(plain, 1, F.pmod(draw(40), F.lit(5)).cast("int") + 3), pick(41, "!", "@", "#", "$", "?"), F.substring(digits, 1, 2), pick(42, "", "!", "%Q", "@x"), F.substring(letters, 1, 3)), F.concat(pick(43, "password", "passwd", "pwd", "secret"), pick(44, "=", ": ", "='")), 1),
        (F.concat(pick(45, "john", "info", "jane", "sales"), F.lit("@"), F.substring(words, 1, 7), F.lit(".com")), pick(46, "key: ", "token: ", "private: "), 0),
        (hexed(40), other, 0),
        (F.concat(hexed(8), F.lit("-"), F.substring(long, 9, 4), F.lit("-4"), F.substring(long, 14, 3), F.lit("-a"), F.substring(long, 18, 3), F.lit("-"), F.substring(long, 22, 12)), pick(25, "uuid ", "id=", "and ", "see "), 0),
        (F.concat(F.lit("4"), F.substring(digits, 1, 15)), prose, 0),
        (F.concat(F.lit("0049"), F.substring(digits, 1, 10)), prose, 0),
        (F.concat(words, F.lit("Id2")), prose, 0),
        (F.concat(F.lit("src/"), words, F.lit("/v2/"), F.substring(words, 1, 6), F.lit(".py")), other, 0),
        (F.concat(F.lit("www."), F.substring(words, 1, 12), F.lit("123.com/"), F.substring(words, 4, 8)), prose, 0),
        (F.concat(F.lit("2024-05-"), F.substring(digits, 1, 2), F.lit("T10.00.00")), prose, 0),
        (F.concat(F.substring(words, 1, 9), F.lit("-"), F.substring(words, 3, 7), F.lit("_"), F.substring(digits, 1, 1)), prose, 0),
        (words, prose, 0),
        (F.concat(F.upper(F.substring(words, 1, 1)), F.substring(words, 2, 30)), prose, 0),
        (F.upper(words), prose, 0),
        (F.concat(F.substring(words, 1, 7), pick(34, "-", "_", ".", "/"), F.substring(words, 4, 9)), pick(35, "", " ", "the ", "token ", "key "), 0),
        (F.concat(F.substring(words, 1, 1), F.repeat(pick(36, "-", "=", "_", "."), 24)), prose, 0),
        (F.concat(F.lit("/"), F.substring(words, 1, 5), F.lit("/"), F.substring(words, 4, 9)), prose, 0),
        (F.concat(base(170), F.reverse(base(170)), base(F.pmod(draw(37), F.lit(150)).cast("int") + 4)), pick(38, "data:image/png;base64,", "src=\"data:font/woff;base64,", "\n", ""), 0),
        (pick(39, "required", "string", "optional", "changeme", "default", "missing", "invalid", "expired"), told, 0),
        (F.concat(pick(26, "password=", "token="), pick(27, "changeme123", "example1234", "xxxxxxxx1111", "your_token_1")), prose, 0),
    ]
    cases = F.array(*(F.struct(v.alias("value"), b.alias("before"), F.when(b.endswith('"'), '"').when(b.endswith("'"), "'").otherwise(" and").alias("after"), F.lit(label).cast("double").alias("label")) for v, b, label in kinds))
    return spark.range(begin, begin + spec.examples).select(F.get(cases, F.pmod(i, F.lit(len(kinds))).cast("int")).alias("f")).select("f.*")


def train(labelled: DataFrame, spec: ForestSpec = ForestSpec(), words: list[str] | None = None) -> RandomForestClassificationModel:
    """``labelled``: value, before, after, label (1.0 a secret). Its size is the caller's; the recipe's is ``examples``."""
    told = features(F.col("value"), F.col("before"), F.col("after"), words or [])
    rows = VectorAssembler(inputCols=[*told], outputCol="features").transform(labelled.select("label", *(c.alias(k) for k, c in told.items())))
    return RandomForestClassifier(numTrees=spec.trees, maxDepth=spec.depth, seed=spec.seed, featureSubsetStrategy="sqrt").fit(rows.select("label", "features"))


def voted(model: RandomForestClassificationModel, found: DataFrame, spec: ForestSpec, words: list[str] | None = None) -> DataFrame:
    """The columns of ``found`` (with value, before, after), the forest's vote, and whether it makes a secret."""
    told = features(F.col("value"), F.col("before"), F.col("after"), words or [])
    keep = [c for c in found.columns if c not in ("before", "after")]
    rows = VectorAssembler(inputCols=[f"f_{k}" for k in told], outputCol="features").transform(found.select(*keep, *(c.alias(f"f_{k}") for k, c in told.items())))
    vote = F.get(vector_to_array("probability"), F.lit(1))
    return model.transform(rows.select(*keep, "features")).select(*keep, vote.alias("vote"), (vote >= spec.least).alias("secret"))


def measure(model: RandomForestClassificationModel, labelled: DataFrame, spec: ForestSpec = ForestSpec(), words: list[str] | None = None) -> tuple[float, float]:
    """Precision and recall on labelled findings."""
    row = voted(model, labelled, spec, words).agg(F.count_if(F.col("secret") & (F.col("label") == 1)).alias("hit"), F.count_if("secret").alias("told"), F.count_if(F.col("label") == 1).alias("true")).first()
    return row["hit"] / max(1, row["told"]), row["hit"] / max(1, row["true"])


def scan(spark: SparkSession, docs: DataFrame, labelled: DataFrame | None = None, spec: ForestSpec = ForestSpec(), words: list[str] | None = None) -> DataFrame:
    """``doc_id, no, value, vote, secret`` for every candidate finding."""
    model = train(recipe(spark, spec) if labelled is None else labelled, spec, words)
    return voted(model, findings(docs), spec, words).select("doc_id", "no", "value", "vote", "secret")
