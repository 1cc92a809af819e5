"""Secret scan with a random forest against false positives.

A broad pattern proposes candidates: every run of 16 or more key characters, every value of 6 or
more that is assigned to a word such as ``password``, and private keys' opening lines.  Each gets
features of its length, character transitions (changes of character class, common letter
pairs), dictionary coverage (letters in known words), path and neighbouring words (of the text on
both sides, other candidates included); a forest trained on labelled findings votes.  The forest is fitted by Spark's own learner on a bounded generated sample
(:data:`FINDINGS` rows, fixed seed) and then written out as SQL expressions, so documents
are scanned in one pass without a shuffle.

Defined cases: a null text has no candidates; rows are scanned one by one, so repeated rows
and ids do not matter; other columns pass through, of any name but ``findings`` and those in
:data:`OWN`, which raise; positions are in code points, from 0; very long texts and runs are scanned
whole; U+0001 counts as a space; an empty table gives no rows.
"""

from __future__ import annotations

import random
import string
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Labelled findings that the forest is fitted on; the bound does not grow with the corpus.
FINDINGS = 1200
TREES, DEPTH = 15, 5
AROUND = 40
MASK = "[SECRET]"
OWN = ("_parts", "_seen", "_ends")
#: Words near keys, common letter pairs, prefixes that issuers use, common words of four languages and of code.
NEAR = r"(?i)(pass(word|wd|phrase)?|pwd|secret|token|api[_-]?key|access[_-]?key|auth(orization)?|bearer|credential|private[_-]?key|client[_-]?secret)"
PAIRS = r"(th|he|in|er|an|re|on|at|en|nd|ti|es|or|te|of|ed|is|it|al|ar|st|to|nt|ng|se|ha|as|ou|io|le|ve|co|me|de|hi|ri|ro|ic|ne|ea|ra|ce|li|ch|ll|be|ma|si|om|ur)"
ISSUED = r"^(AKIA|ASIA|ghp_|gho_|ghs_|github_pat_|glpat-|xox[abpr]-|sk_live_|sk_test_|rk_live_|sk-|AIza|ya29|eyJ|npm_|pypi-|SG\.|-----BEGIN)"
WORDS = (
    "the and that have with this from they will would there their what about which when make like time just know take people into year your good some could them other than then look only come over think also back after "
    "work first well even want because these give most under between while where being through before must same great again very still should never world house place point home water number part long little state "
    "und der die das nicht eine sich auch werden haben einen wird sind noch nach zeit jahr mehr immer über les des une est pour dans qui pas sur plus avec tout faire être ses comme mais leur los las que del para con una por más como pero "
    "default example change user name value test none null true false file path data index class function string return system server config local public static import version license keyboard correct horse battery staple"
)
DICTIONARY = "(" + "|".join(sorted({w for w in WORDS.split() if len(w) > 2}, key=lambda w: (-len(w), w))) + ")"
#: What is assigned to a word near keys (with what stands before it), a run of 16 or more key characters, a private key's opening line.
VALUE = r"""((?i:pass(?:word|wd|phrase)?|pwd|secret|token|api[_-]?key|access[_-]?key|auth(?:orization)?|credential|private[_-]?key|client[_-]?secret)["']?\s{0,3}[:=]\s{0,3}["']?)([^\s"',;<>()\x01]{5,}[^\s"',;<>()\x01.?:])"""
RUN = r"(?<![A-Za-z0-9_+/\-])([A-Za-z0-9_+/\-]{16,}+={0,2}|-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----)"
CANDIDATE = f"{VALUE}|{RUN}"
FEATURES = ["length", "digits", "uppers", "symbols", "transitions", "pairs", "coverage", "hex", "path", "near", "assigned", "quoted", "issued", "words", "distinct"]


def _count(text, pattern: str):
    return F.length(text) - F.length(F.regexp_replace(text, pattern, ""))


def features(before, found, after) -> dict[str, Column]:
    """Numbers about one candidate and the text on both sides of it."""
    n = F.greatest(F.length(found), F.lit(1)).cast("double")
    kinds = F.regexp_replace(F.regexp_replace(F.regexp_replace(found, "[a-z]+", "a"), "[A-Z]+", "A"), "[0-9]+", "9")
    flag = lambda c: F.when(c, 1.0).otherwise(0.0)
    return {
        "length": n,
        "digits": _count(found, "[0-9]") / n,
        "uppers": _count(found, "[A-Z]") / n,
        "symbols": _count(found, "[^A-Za-z0-9]") / n,
        "transitions": (F.length(kinds) - 1) / n,
        "pairs": _count(F.lower(found), PAIRS) / n,
        "coverage": _count(F.lower(found), DICTIONARY) / n,
        "hex": flag(found.rlike("^[0-9a-f]+$")),
        "path": flag(found.contains("/") | before.rlike(r"[/\\.]$")) + _count(found, "[/_-]") / n,
        "near": flag(before.rlike(NEAR)),
        "assigned": flag(before.rlike(r"[=:]\s*[\"']?$")),
        "quoted": flag(before.rlike("[\"']$") & after.rlike("^[\"']")),
        "issued": flag(found.rlike(ISSUED)),
        "words": flag(before.rlike(r"(?i)(commit|sha|md5|uuid|id|isbn|card|phone|order|invoice|version|checksum|hash|rev)\W{0,3}$")),
        "distinct": F.size(F.array_distinct(F.split(found, ""))) / n,
    }


def labelled_findings(count: int = FINDINGS, seed: int = 17) -> list[tuple[str, str, str, float]]:
    """(before, candidate, after, label): half secrets of usual kinds, half look-alikes."""
    rng = random.Random(seed)
    pick = lambda letters, n: "".join(rng.choice(letters) for _ in range(n))
    alnum, hexa = string.ascii_letters + string.digits, "0123456789abcdef"
    syllables = "th er an in on re ti es or ed st nd ha ou le en at ing tion ble ach keit lich que eau ment ción ado".split()
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randrange(1, 5)))
    known = lambda: rng.choice([w for w in WORDS.split() if len(w) > 2])
    prose = lambda: " ".join(word() for _ in range(5))[-AROUND:]
    name = lambda: rng.choice(["password", "token", "secret", "api_key", "apikey", "API-KEY", "access_key", "auth", "passwd", "client_secret"])
    secret = [
        lambda: (f"{prose()} {name()} = \"", pick(hexa, rng.choice([32, 40, 64])), "\" "),
        lambda: (f"{prose()} {name()}=", pick(hexa, rng.randrange(16, 40)), f" {word()}"),
        lambda: (f"{prose()} {name()}: ", pick(alnum, rng.randrange(16, 48)), f" {word()}"),
        lambda: (f"{prose()} {name()} '", pick(alnum + "+/", 40), "'"),
        lambda: (prose() + " ", "AKIA" + pick(string.ascii_uppercase + string.digits, 16), f" {word()}"),
        lambda: (prose() + " ", rng.choice(["ghp_", "glpat-", "sk_live_", "xoxb-", "npm_"]) + pick(alnum, rng.randrange(20, 37)), f" {word()}"),
        lambda: (f"{prose()} Bearer ", "eyJ" + pick(alnum + "_-", rng.randrange(30, 80)), "\n"),
        lambda: (prose() + "\n", "-----BEGIN RSA PRIVATE KEY-----", "\nMII"),
        lambda: (prose() + " ", "AIza" + pick(alnum + "_-", 35), f" {word()}"),
        lambda: (f"{prose()} {name()}=", pick(alnum, rng.randrange(6, 16)), f" {word()}"),
        lambda: (f"{prose()} {name()}: \"", pick(alnum + "!#$%&*?@", rng.randrange(8, 20)), "\""),
        lambda: (f"{prose()} {name()} = ", pick(string.ascii_letters, rng.randrange(16, 40)), f" {word()}"),
        lambda: (f"{prose()} {name()}='", known() + pick(string.digits, rng.randrange(1, 4)) + pick("!#$%&*?", 1), "'"),
    ]
    other = [
        lambda: (prose() + " ", pick(string.digits, rng.choice([16, 16, 17, 18, 20])), f" {word()}"),
        lambda: (f"{prose()} commit ", pick(hexa, 40), f" {word()}"),
        lambda: (f"{prose()} sha256:", pick(hexa, 64), " "),
        lambda: (f"{prose()} id=", "-".join(pick(hexa, n) for n in (8, 4, 4, 4, 12)), "&"),
        lambda: (prose() + " ", word() + word() + word() + pick(string.digits, rng.randrange(1, 5)), f" {word()}"),
        lambda: (prose() + " /", "/".join([word(), word(), word() + pick(string.digits, 3)]), ".html"),
        lambda: (f"{prose()} www.{word()}.com/", f"{word()}-{word()}-{word()}-{rng.randrange(9999)}", "?"),
        lambda: (prose() + " ", f"{word()}_{word()}_{word()}_{rng.randrange(99)}", "("),
        lambda: (prose() + "\n", pick("-=_", 3) + "-" * rng.randrange(14, 60) + pick(string.digits, 1), "\n"),
        lambda: (prose() + " ", f"{rng.randrange(1990, 2030)}-{rng.randrange(10, 13)}-{rng.randrange(10, 29)}T{rng.randrange(10, 24)}-00-00", "Z"),
        lambda: (f"{prose()} {name()} {word()} ", word() + word() + word() + word() + pick(string.digits, 1), f" {word()}"),
        lambda: (f"{prose()} {name()}=", "xxxxxxxxxxxxxxxxxxxx" + pick(string.digits, 1), " "),
        lambda: (f"{prose()} ", pick(hexa, 40), f" {word()}"),
        lambda: (f"{prose()} ", "".join(word() for _ in range(8))[: rng.randrange(16, 40)], f" {word()}"),
        lambda: (f"{prose()} ", pick(rng.choice("-_+/"), rng.randrange(16, 60)), "\n"),
        lambda: (f"{prose()} {name()}: ", (known() + word())[:20].ljust(6, "e"), f" {word()}"),
        lambda: (f"{prose()} {name()} = ", f"{known()}.{known()}", f"({word()}"),
        lambda: (f"{prose()} ", known() + known().title() + known().title() + known().title(), f" {word()}"),
        lambda: (f"{prose()} {rng.choice(['card', 'phone', 'isbn', 'order'])} ", pick(string.digits, rng.randrange(16, 20)), f" {word()}"),
    ]
    rows = []
    for i in range(count):
        kinds = secret if i % 2 else other
        before, found, after = kinds[(i // 2) % len(kinds)]()
        rows.append((before[-AROUND:], found, after, float(i % 2)))
    return rows


def trained(spark: SparkSession, findings: list | None = None):
    """The forest of :data:`TREES` trees over labelled findings."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    rows = spark.createDataFrame(findings or labelled_findings(), "before string, found string, after string, label double").coalesce(1)
    made = features(F.col("before"), F.col("found"), F.col("after"))
    table = rows.select("label", *(made[c].cast("double").alias(c) for c in FEATURES))
    table = VectorAssembler(inputCols=FEATURES, outputCol="features").transform(table)
    return RandomForestClassifier(numTrees=TREES, maxDepth=DEPTH, seed=17, subsamplingRate=0.9, featureSubsetStrategy="sqrt").fit(table)


def _voted(node, values: list) -> Column:
    if node.subtreeDepth() == 0:
        return F.lit(float(node.prediction()))
    split = node.split()
    left = values[split.featureIndex()] <= F.lit(float(split.threshold()))
    return F.when(left, _voted(node.leftChild(), values)).otherwise(_voted(node.rightChild(), values))


def score(forest, values: list) -> Column:
    """Share of the trees that call a candidate a secret, as one expression over its features."""
    trees = list(forest._java_obj.trees())
    return reduce(lambda a, b: a + b, [_voted(t.rootNode(), values) for t in trees]) / len(trees)


def scanned(docs: DataFrame, forest=None, least: float = 0.5) -> DataFrame:
    """``docs`` with ``findings``: array of (start, found, score, is_secret), empty without candidates."""
    for name in ("findings", *OWN):
        if name in docs.columns:
            raise ValueError(f"a column named {name} clashes with the result")
    forest = forest or trained(docs.sparkSession)
    text = F.translate(F.coalesce(F.col("text").cast("string"), F.lit("")), "\x01", " ")
    cut = F.split(F.regexp_replace(text, CANDIDATE, "$1\x01$2$3\x01"), "\x01", -1)
    parts = docs.withColumn("_parts", F.when(text.rlike(CANDIDATE), cut))
    sizes = F.transform("_parts", lambda p: F.length(p))
    ends = F.aggregate(sizes, F.array(F.lit(0)), lambda acc, n: F.concat(acc, F.array(F.element_at(acc, -1) + n)))
    parts = parts.withColumn("_ends", F.when(F.size("_parts") > 0, ends))
    odd = F.when(F.size("_parts") > 2, F.sequence(F.lit(2), F.size("_parts") - 1, F.lit(2))).otherwise(F.array().cast("array<int>"))

    def seen(i):
        found = F.element_at("_parts", i)
        ahead = F.least(F.lit(4), i - 1)
        before = F.array_join(F.slice("_parts", i - ahead, ahead), "")
        near = F.substr(before, F.greatest(F.lit(1), F.length(before) - (AROUND - 1)), F.lit(AROUND))
        made = features(near, found, F.substr(F.array_join(F.slice("_parts", i + 1, F.lit(3)), ""), F.lit(1), F.lit(AROUND)))
        return F.struct(F.element_at("_ends", i).alias("start"), found.alias("found"), F.array(*(made[c].cast("double") for c in FEATURES)).alias("x"))

    parts = parts.withColumn("_seen", F.when(F.size("_parts") > 0, F.transform(odd, seen)).otherwise(F.lit(None)))

    def judged(s):
        return F.struct(s.start.alias("start"), s.found.alias("found"), score(forest, [F.get(s.x, F.lit(k)) for k in range(len(FEATURES))]).alias("score"))

    parts = parts.withColumn("_seen", F.transform("_seen", judged))
    done = F.transform("_seen", lambda s: F.struct(s.start.alias("start"), s.found.alias("found"), s.score.alias("score"), (s.score >= least).alias("is_secret")))
    return parts.withColumn("findings", F.coalesce(done, F.array().cast("array<struct<start:int,found:string,score:double,is_secret:boolean>>"))).select(*(F.col(f"`{c}`") for c in docs.columns), "findings")


def findings(docs: DataFrame, forest=None) -> DataFrame:
    """One row per candidate: doc_id, start, found, score, is_secret.

    The outer explode keeps the planner from inferring a filter on the array, which would scan every text again to evaluate it.
    """
    each = scanned(docs.select("doc_id", "text"), forest).select("doc_id", F.explode_outer("findings").alias("f")).where("f is not null")
    return each.select("doc_id", F.col("f.start").cast("long").alias("start"), "f.found", "f.score", "f.is_secret")


def redacted(docs: DataFrame, forest=None) -> DataFrame:
    """The rows of ``docs`` with secrets replaced by :data:`MASK`; ``n_chars``, where there is one, follows."""
    marked = scanned(docs, forest).withColumn("findings", F.filter("findings", lambda f: f.is_secret))
    text = F.col("text")
    none = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("kept"))
    kept = F.aggregate(
        "findings",
        none,
        lambda acc, f: F.struct((f.start + F.length(f.found)).alias("at"), F.concat(acc.kept, F.array(F.substr(text, acc.at + 1, f.start - acc.at), F.lit(MASK))).alias("kept")),
        lambda acc: F.concat(F.array_join(acc.kept, ""), F.substr(text, acc.at + 1)),
    )
    out = marked.withColumn("text", F.when(F.size("findings") > 0, kept).otherwise(text))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.size("findings") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars")))
    return out.select(*(F.col(f"`{c}`") for c in docs.columns))
