"""Secret scans: a random forest tells secrets from other long tokens, with DataFrame functions and
the JVM's own learner alone.

Candidates are all runs of TOKEN characters and every value after an announcing name, of any length
and alphabet: `name=value`, `name = "value"`, `name: value`, `name is value` or `name value`; a value
in quotes goes on to the closing quote of its line.  Features of each: length, shares of digits,
capitals and signs, changes between character classes, share of it that dictionary pieces cover, signs
of a path or address, what the words beside it and the name before it say, and whether an assignment
stands between.  Words of signs alone are not neighbours.  The forest is fitted on labelled findings;
a findings table (word, before, after, secret, and joint, the text from `before` up to the word) can be
given, and `labelled_findings` makes one by rule, as the given tables hold none.

A secret run is masked wherever it stands in its document, any other secret wherever the same name
announces it, so a short value leaves like words alone.

Defined results: a null or empty text has no candidates; repeated rows are scanned like others; a
text without secrets stays as it is.
"""

from __future__ import annotations

import random
import string
from functools import cache

from pyspark.ml import PipelineModel
from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.ml.functions import vector_to_array
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import table

TOKEN = r"[A-Za-z0-9+/_\-]{12,}={0,2}"
#: Quick test of a word before the token pattern is tried.
MAYBE = r"[A-Za-z0-9+/_\-]{12,}"
SPACE = r"\x20\x09-\x0D"
#: Words that join a name and its value and are nobody's neighbours.
GLUE = r"^([=:>\-|\"'`(\[{,.;*#]*|(?i:is|was|are)[:=]?)$"
#: First letters of ANNOUNCES: a scan of a whole text tries its alternatives there only.
INITIALS = "(?=[abcpstABCPST])"
MASK = "[SECRET]"
SECRET_FROM = 0.5
TREES, DEPTH, SEED, FINDINGS = 24, 7, 20, 4000

# Pieces of common words, names that announce a secret, names that announce other tokens
PIECES = ["able", "about", "and", "app", "back", "build", "class", "com", "con", "data", "date", "doc", "ent", "ers", "est", "file", "for", "from", "get", "http", "ing", "item", "ions", "lib", "line", "list", "main", "ment", "name", "net", "node", "not", "org", "page", "part", "port", "pro", "set", "src", "test", "that", "the", "tion", "user", "util", "ver", "with", "www"]
ANNOUNCES = r"(?i)(pass|pwd|secret|token|api.?key|access.?key|credential|auth|bearer|private)"
DENIES = r"(?i)(commit|sha|md5|digest|checksum|uuid|guid|version|build|order|invoice|isbn|http|www|file|path|page|item|image|authors?\b|passage|passenger|secretary)"
FEATURES = ["size", "digits", "capitals", "changes", "covered", "hexadecimal", "path", "said", "denied", "named", "prefixed", "assigned", "signs"]
#: A name at the end of the word before, a name and an assignment within a word, and a value: in quotes or bare.
NAME = ANNOUNCES + r"[\w.\-]*[\"'`)\]]*"
NAME_LAST = NAME + r"[=:]*>?$"
NAME_FIRST = NAME + r"[=:]+>?(?=[^=:>])"
BARE = r"^[=:>(\[{]*(\"[^\"\n]+|'[^'\n]+|`[^`\n]+|[^\"'`%s][^%s]*?(?=[,;.)\]}\"'`]*$))" % (SPACE, SPACE)
OPENING = r"[=:>(\[{]*[\"'`]?"
QUOTED = r"^[^%s\"'`]*[\"'`]*[^%s\"'`]*([\"'`])[^\n]*?\1" % (SPACE, SPACE)


def _share(pattern: str, value: Column) -> Column:
    return (F.length(value) - F.length(F.regexp_replace(value, pattern, ""))) / F.greatest(F.length(value), F.lit(1))


def features(found: DataFrame) -> DataFrame:
    """`found` (word, before, after, value, prefix, lead) with the columns FEATURES."""
    value, word = F.col("value"), F.col("word")
    classes = F.regexp_replace(F.regexp_replace(F.regexp_replace(F.regexp_replace(value, "[0-9]", "9"), "[A-Z]", "A"), "[a-z]", "a"), "[^9Aa]", "-")
    # the name that the word itself puts before the value
    name = F.regexp_replace("prefix", r"[=:\"']+$", "")
    near = F.concat_ws(" ", "before", "after")
    number = lambda c: F.coalesce(c.cast("double"), F.lit(0.0))
    return found.withColumns(
        {
            "size": F.length(value).cast("double"),
            "digits": _share("[0-9]", value),
            "capitals": _share("[A-Z]", value),
            "changes": (F.length(F.regexp_replace(classes, r"(.)\1+", "$1")) - 1) / F.greatest(F.length(value), F.lit(1)),
            "covered": _share("(?i)(" + "|".join(PIECES) + ")", value),
            "hexadecimal": number(value.rlike("^[0-9a-f]+$") | value.rlike("^[0-9A-F]+$")),
            "path": F.length(value) - F.length(F.replace(value, F.lit("/"), F.lit(""))) + number(word.rlike(r"(?i)(://|\.(html?|png|jpe?g|py|txt|js|css|org|com|net))")) * 2.0,
            "said": number(near.rlike(ANNOUNCES)),
            "denied": number(F.concat_ws(" ", near, name).rlike(DENIES)),
            "named": number(name.rlike(ANNOUNCES)),
            "assigned": number(F.col("lead").rlike(r"(?i)([=:>]|\b(is|was|are))[\s\"'`(\[{]*$")),
            "signs": _share("[^A-Za-z0-9]", value),
            "prefixed": number(value.rlike(r"^(AKIA|ASIA|ghp_|gho_|ghs_|glpat-|xox[abpr]-|sk_live_|sk-|AIza|SG\.|npm_|hf_)")),
        }
    )


def labelled_findings(spark: SparkSession, rows: int = FINDINGS) -> DataFrame:
    """(word, before, after, secret, joint): findings made by rule from a fixed seed, about half of
    them secrets of well-known forms or announced ones, half tokens that only look alike."""
    rng = random.Random(SEED)
    chars = string.ascii_letters + string.digits
    plain = lambda n: "".join(rng.choices(chars, k=n))
    hexa = lambda n: "".join(rng.choices("0123456789abcdef", k=n))
    digits = lambda n: "".join(rng.choices(string.digits, k=n))
    syllables = lambda n: "".join(rng.choices(["the", "tion", "er", "and", "ing", "ver", "un", "es", "re", "men", "ci", "la"], k=n))
    pick = rng.choice
    common = lambda: pick(["of", "the", "and", "in", "that", "con", "der", "les", "is", "was", "para", "und"])
    name = lambda: pick(["password", "passwd", "pwd", "secret", "token", "TOKEN", "api_key", "access_key", "auth_token", "credential", "private_key", "client_secret"])
    deny = lambda: pick(["commit", "sha1", "checksum", "digest", "md5", "version", "build", "uuid"])

    def told(called: str, value: str) -> tuple[str, str, str]:
        """A value assigned to a name; without a blank the whole is one word."""
        sign, quote = pick(["=", ":", " = ", ": ", " : ", " is ", " => "]), pick(["", "", '"', "'"])
        if " " not in sign:
            near = common()
            return called + sign + quote + value + quote, near, near + " "
        return quote + value + quote + pick(["", "", "", ",", ";"] + ["!!", "###"] * (quote != "")), called, called + sign

    def bare(word: str, near: str) -> tuple[str, str, str]:
        return word, near, near + " "

    letters = lambda: pick([syllables(4), syllables(6), syllables(8), syllables(4).capitalize()])
    secrets = [
        lambda: bare("AKIA" + plain(16).upper(), common()),
        lambda: bare("ghp_" + plain(36), common()),
        lambda: bare(pick(["password=", "passwd:", "secret=", "token=", "api_key=", "auth_token="]) + hexa(18), common()),
        lambda: bare(pick(["password=", "secret=", "access_key=", "token="]) + plain(24), common()),
        lambda: bare(plain(40), pick(["secret", "token:", "password", "Bearer", "api_key"])),
        lambda: bare("sk_live_" + plain(24), common()),
        lambda: bare(hexa(32), pick(["secret", "token:", "password:", "api-key"])),
        lambda: bare(digits(16), common()),
        lambda: told(name(), hexa(18)),
        lambda: told(name(), hexa(32)),
        lambda: told(name(), hexa(40)),
        lambda: told(name(), hexa(40).upper()),
        lambda: told(name(), plain(24)),
        lambda: told(name(), plain(40)),
        lambda: told(name(), plain(8)),
        lambda: told(name(), syllables(2).capitalize() + digits(1) + pick(["&", "!", "#", "", "$"]) + digits(1)),
        lambda: told(name(), syllables(2) + digits(2)),
        lambda: told(name(), digits(6)),
        lambda: told(name(), letters()),
    ]
    others = [
        lambda: bare(hexa(40), pick(["commit", "sha1", "checksum", "digest"])),
        lambda: bare("-".join(map(hexa, (8, 4, 4, 4, 12))), pick(["uuid", "guid", "id", "of"])),
        lambda: bare(f"https://example.org/{syllables(3)}/{hexa(12)}.html", common()),
        lambda: bare(syllables(6) + str(rng.randrange(90)), common()),
        lambda: bare(f"/usr/lib/{syllables(3)}/file{rng.randrange(9)}.txt", common()),
        lambda: bare(f"2024-05-{digits(2)}-{syllables(2)}", common()),
        lambda: bare("-".join(map(digits, (4, 4, 4))), pick(["order", "invoice", "tel", "call"])),
        lambda: bare(f"{syllables(2)}_{syllables(2)}_{rng.randrange(50)}", common()),
        lambda: told(deny(), hexa(40)),
        lambda: told(deny(), hexa(40).upper()),
        lambda: told(deny(), hexa(32)),
        lambda: bare(letters(), common()),
        lambda: bare(syllables(5).capitalize() + pick(["", ".", "!!"]), common()),
        lambda: bare(syllables(5).upper(), common()),
        lambda: bare(syllables(2) + pick("-/_") + syllables(2) + pick("-/_") + syllables(1), common()),
        lambda: bare(pick(["client_secret_name", "password_policy", "authentication", "access_key_rotation", "private-repository"]), common()),
        # names in running text, with nothing assigned
        lambda: bare(pick([common(), syllables(1), syllables(2), syllables(4)]), pick(["secret", "token", "password", "private", "passage", "author", "Secret", "pass"])),
    ]
    kinds = [(k, 1.0) for k in secrets] + [(k, 0.0) for k in others]
    made = []
    for i in range(rows):
        kind, secret = kinds[i % len(kinds)]
        word, before, joint = kind()
        made.append((word, before, common(), secret, joint))
    return spark.createDataFrame(made, "word string, before string, after string, secret double, joint string")


def _announced(word: Column, before: Column) -> Column:
    """The value that a name in `word` or at the end of `before` announces, or null."""
    rest = F.when(word.rlike(NAME_FIRST), F.regexp_replace(word, "^.*?" + NAME_FIRST, "")).when(before.rlike(NAME_LAST), word)
    return F.nullif(F.regexp_replace(F.regexp_extract(rest, BARE, 1), "^[\"'`]", ""), F.lit(""))


def _values(words: DataFrame) -> DataFrame:
    """One row for each candidate of the columns word and phrase (the word up to its closing quote):
    prefix is the word's text before the value, lead the text from the word before up to the value,
    lead_in the name and sign that announce it (nothing for runs)."""
    if "phrase" not in words.columns:
        words = words.withColumn("phrase", F.col("word"))
    if "joint" not in words.columns:
        words = words.withColumn("joint", F.concat("before", F.lit(" ")))
    runs = F.array_distinct(F.regexp_extract_all("word", F.lit(TOKEN), F.lit(0)))
    told = words.withColumns({"runs": runs, "told": _announced(F.col("phrase"), F.col("before"))})
    held = F.transform("runs", lambda v: F.struct(v.alias("value"), F.lit(True).alias("is_run"), F.col("word").alias("word"), F.call_function("substring_index", F.col("word"), v, F.lit(1)).alias("prefix"), F.lit("").alias("lead_in")))
    inside = F.col("phrase").rlike(NAME_FIRST)
    prefix = F.when(inside, F.regexp_extract("phrase", "^.*?" + NAME_FIRST + OPENING, 0)).otherwise(F.regexp_extract("phrase", "^" + OPENING, 0))
    lead_in = F.when(inside, prefix).otherwise(F.concat(F.coalesce("joint", F.lit("")), prefix))
    more = F.array(F.struct(F.col("told").alias("value"), F.lit(False).alias("is_run"), F.col("phrase").alias("word"), prefix.alias("prefix"), lead_in.alias("lead_in")))
    every = F.when(F.col("told").isNull() | F.array_contains("runs", F.col("told")), held).otherwise(F.concat(held, more))
    one = told.withColumn("every", every).drop("word", "phrase", "runs", "told").withColumn("x", F.explode("every")).drop("every").select("*", "x.*").drop("x")
    return one.withColumn("lead", F.concat(F.coalesce("joint", F.lit("")), "prefix")).drop("joint")


def train(findings: DataFrame) -> PipelineModel:
    found = features(_values(findings)).select("secret", *FEATURES)
    forest = RandomForestClassifier(featuresCol="f_", labelCol="secret", numTrees=TREES, maxDepth=DEPTH, seed=SEED, probabilityCol="p_", predictionCol="y_", rawPredictionCol="r_")
    assembler = VectorAssembler(inputCols=FEATURES, outputCol="f_")
    rows = assembler.transform(found).coalesce(1).persist()
    try:
        return PipelineModel([assembler, forest.fit(rows)])
    finally:
        rows.unpersist()


@cache
def _trained(spark: SparkSession) -> PipelineModel:
    return train(labelled_findings(spark))


def candidates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, twin, at, word, before, after, phrase, joint): words that may hold a secret, their
    place among the document's words, their neighbours, and the text around a value in quotes."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text).alias("twin"), text.alias("text"))
    # most texts hold a long run, so the names are looked for once
    rows = rows.withColumn("names", F.col("text").rlike(INITIALS + ANNOUNCES)).where(F.col("text").rlike(MAYBE) | F.col("names"))
    # each word with the blanks after it, so that any stretch can be put together again
    rows = rows.select("doc_id", "twin", "names", F.split("text", rf"(?<=[{SPACE}])(?=[^{SPACE}])", -1).alias("parts"))
    bare = F.filter(F.transform("parts", lambda x, i: F.struct(i.alias("i"), F.rtrim(x, F.lit(" \t\n\x0b\x0c\r")).alias("word"))), lambda s: ~s.word.rlike(GLUE))
    rows = rows.select("doc_id", "twin", "names", "parts", bare.alias("w"))
    word = lambda k: F.get("w", k).getField("word")
    place = lambda k: F.get("w", k).getField("i")
    # two words can make one name
    before = lambda k: F.when(word(k - 1).rlike("(?i)^key") & word(k - 2).rlike("(?i)(api|access)$"), F.concat_ws(" ", word(k - 2), word(k - 1))).otherwise(word(k - 1))
    named = lambda k: F.col("names") & (word(k).rlike(NAME_FIRST) | F.coalesce(before(k).rlike(NAME_LAST), F.lit(False)))
    hits = F.filter(F.transform("w", lambda _, i: i), lambda k: word(k).rlike(MAYBE) | named(k))

    def around(k: Column) -> Column:
        """What the rest needs of the words, so that no word list leaves its document's row."""
        joint = F.array_join(F.slice("parts", F.coalesce(place(k - 1), place(k)) + 1, place(k) - F.coalesce(place(k - 1), place(k))), "")
        rest = F.array_join(F.slice("parts", place(k) + 1, F.size("parts")), "")
        # a quote that opens in this word and closes in a later one
        opens = named(k) & word(k).rlike("^[^\"'`]*([\"'`][^\"'`]*|[\"'`][^\"'`]*[\"'`][^\"'`]*[\"'`][^\"'`]*)$")
        phrase = F.when(opens, F.coalesce(F.nullif(F.regexp_extract(rest, QUOTED, 0), F.lit("")), word(k))).otherwise(word(k))
        return F.struct(place(k).alias("at"), word(k).alias("word"), before(k).alias("before"), word(k + 1).alias("after"), phrase.alias("phrase"), joint.alias("joint"))

    # a plain explode would bring in a filter on the array's size, which works all words out a second time
    return rows.select("doc_id", "twin", F.explode_outer(F.transform(hits, around)).alias("x")).where(F.col("x").isNotNull()).select("doc_id", "twin", "x.*")


def scan(docs: DataFrame, model: PipelineModel | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each candidate: doc_id, twin, at, value, before, after, p_secret, is_secret, and
    lead_in and whether it is a run of TOKEN characters."""
    model = model or _trained(docs.sparkSession)
    scored = model.transform(features(_values(candidates(docs, id_col, text_col))))
    p = F.element_at(vector_to_array("p_"), 2)
    return scored.select("doc_id", "twin", "at", "value", "before", "after", p.alias("p_secret"), (p >= SECRET_FROM).alias("is_secret"), "lead_in", "is_run")


def mask_secrets(docs: DataFrame, model: PipelineModel | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """`docs`, all columns and rows, with every secret in the text replaced by MASK, and the column
    n_secrets_ (distinct secrets of the document)."""
    found = scan(docs, model, id_col, text_col).where("is_secret").groupBy(F.col("doc_id").alias("key"), "twin").agg(F.collect_set(F.struct("is_run", (-F.length("value")).alias("less"), F.col("lead_in").alias("lead"), "value")).alias("secrets"))
    names = docs.columns
    text = F.coalesce(F.col(f"row.`{text_col}`").cast("string"), F.lit(""))
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row")).withColumns({"id": F.col(f"row.`{id_col}`").cast("long"), "same": F.xxhash64(text)})
    both = packed.join(found, F.col("id").eqNullSafe(F.col("key")) & (F.col("same") == F.col("twin")), "left")
    masked = F.aggregate(F.array_sort("secrets"), text, lambda t, s: F.replace(t, F.concat(s.lead, s.value), F.concat(s.lead, F.lit(MASK))))
    out = {c: F.col("row").getField(c) for c in names}
    out[text_col] = F.when(F.col("secrets").isNotNull(), masked).otherwise(F.col("row").getField(text_col))
    return both.select(*[v.alias(k) for k, v in out.items()], F.coalesce(F.when(F.col("secrets").isNotNull(), F.size(F.array_distinct("secrets.value"))), F.lit(0)).cast("long").alias("n_secrets_"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every candidate of all documents with the forest's verdict."""
    out = scan(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.col("at").cast("long").alias("word_index"), "value", "before", "after", F.round("p_secret", 6).alias("p_secret"), "is_secret")
