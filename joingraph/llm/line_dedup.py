"""Repeated runs of lines, found by winnowing, with DataFrame functions alone.

The lines with a word of each document are hashed.  In every window of RUN lines side by side the
least hash (the later one among equals) is selected, so every repeated run of RUN lines or more
shares a selected line, its fingerprint; only selected positions leave the document, each with the
RUN - 1 line hashes before and after it.  A fingerprint's positions are joined with its first holder
(document id, then line), and each match is extended line by line both ways.  Windows around a
position that the first holder does not share are joined again, by fingerprint and window, with the
first that holds the same window.  What an earlier position matches goes; the first one stays, other
lines and blank ones stay too.

Every join is with one first holder, and groups are reduced to it on the map side before they are
shuffled, so a line in a third of all documents costs one row from each task and no pairs.  Work and
memory are linear in a document's lines.

Defined results: a null or empty text has no lines and stays as it is; rows with a null id are the
last; repeated rows have equal positions, so neither is later; documents of fewer than RUN lines
hold no run.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.llm.common import NO_ID, table

RUN = 2
WORD = r"[^\x20\x09-\x0D]"


def _lines() -> F.Column:
    return F.split("text", "\n", -1)


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(int(NO_ID))).alias("key"), F.xxhash64(text).alias("twin"), text.alias("text"))


def positions(keyed: DataFrame, run: int = RUN) -> DataFrame:
    """(key, twin, at, mark, left, right, lines): each selected line's place among the worded lines, its
    hash, the hashes of the lines beside it (RUN - 1 at most), and the numbers of all these lines."""
    worded = F.filter(F.transform(_lines(), lambda x, i: F.struct(i.alias("i"), F.when(x.rlike(WORD), F.xxhash64(x)).alias("h"))), lambda s: s.h.isNotNull())
    lined = keyed.select("key", "twin", worded.alias("w")).select("key", "twin", F.transform("w", lambda s: s.h).alias("h"), F.transform("w", lambda s: s.i).alias("i"))
    n = F.size("h")
    starts = F.when(n >= run, F.sequence(F.lit(0), F.greatest(n - run, F.lit(0)))).otherwise(F.array().cast("array<int>"))
    least = lambda s: -F.least(*[F.struct(F.get("h", s + o).alias("h"), (-(s + o)).alias("p")) for o in range(run)]).p
    selected = F.array_distinct(F.transform(starts, least))
    lined = lined.select("key", "twin", "h", "i", F.explode(selected).alias("at"))
    low = F.greatest(F.col("at") - (run - 1), F.lit(0))
    left = F.slice("h", low + 1, F.col("at") - low)
    return lined.select("key", "twin", "at", F.get("h", F.col("at")).alias("mark"), left.alias("left"), F.slice("h", F.col("at") + 2, run - 1).alias("right"), F.slice("i", low + 1, F.col("at") - low + run).alias("lines"))


def _agree(run: int, mine: str, other: str, last: bool) -> F.Column:
    """How many lines beside two positions agree, from the nearest on."""
    near = lambda c, k: F.get(c, F.size(c) - 1 - k) if last else F.get(c, F.lit(k))
    out = F.lit(0)
    for k in reversed(range(run - 1)):
        out = F.when(F.coalesce(near(mine, k) == near(other, k), F.lit(False)), 1 + out).otherwise(F.lit(0))
    return out


def later_runs(keyed: DataFrame, run: int = RUN) -> DataFrame:
    """(key, twin, gone): numbers of the lines of each document that later repeated runs cover."""
    found = positions(keyed, run)
    where = F.struct("key", "twin", "at")
    first = found.groupBy("mark").agg(F.min(F.struct("key", "twin", "at", "left", "right")).alias("f"), F.max(where).alias("last"))
    first = first.select("mark", F.struct("f.key", "f.twin", "f.at").alias("first"), F.col("f.left").alias("left_"), F.col("f.right").alias("right_"), "last").where("first <> last").drop("last")
    met = found.join(first, "mark").where(where > F.col("first"))
    met = met.withColumns({"before": _agree(run, "left", "left_", True), "after": _agree(run, "right", "right_", False)})
    reach = F.size("left") - F.col("before")
    extended = met.where(F.col("before") + F.col("after") >= run - 1).select("key", "twin", F.slice("lines", reach + 1, F.col("before") + F.col("after") + 1).alias("lines"))

    # windows in which the position is the selected one and that its first holder does not share
    rest = []
    for o in range(run):
        own = [F.get("left", F.size("left") - 1 - k) >= F.col("mark") for k in range(o)] + [F.get("right", F.lit(k)) > F.col("mark") for k in range(run - 1 - o)]
        apart = (F.col("before") < o) | (F.col("after") < run - 1 - o)
        test = reduce(lambda a, b: a & b, [F.coalesce(c, F.lit(False)) for c in own], apart)
        window = F.concat(F.slice("left", F.size("left") - o + 1, o), F.array("mark"), F.slice("right", 1, run - 1 - o)) if run > 1 else F.array("mark")
        rest.append(F.when(test, F.struct(F.xxhash64(F.lit(o), window).alias("content"), F.slice("lines", F.size("left") - o + 1, run).alias("lines"))))
    left_over = met.select("key", "twin", "at", F.explode(F.array_compact(F.array(*rest))).alias("x")).select("key", "twin", "at", "x.*")
    holder = left_over.groupBy("content").agg(F.min(where).alias("first"), F.max(where).alias("last")).where("first <> last").select("content", "first")
    again = left_over.join(holder, "content").where(where > F.col("first")).select("key", "twin", "lines")
    return extended.unionByName(again).groupBy("key", "twin").agg(F.array_distinct(F.flatten(F.collect_list("lines"))).alias("gone"))


def line_dedup(docs: DataFrame, run: int = RUN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """`docs`, all its columns and rows, with the later repeated runs taken out of the text, and two
    more columns: n_lines_ and n_removed_ (lines with a word, and those of them that went)."""
    gone = later_runs(_keyed(docs, id_col, text_col), run)
    names = docs.columns
    packed = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("row"), F.coalesce(F.col(id_col).cast("long"), F.lit(int(NO_ID))).alias("key"), F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit(""))).alias("twin"))
    both = packed.join(gone, ["key", "twin"], "left")
    text = F.col("row").getField(text_col)
    both = both.select("row", "gone", F.split(text.cast("string"), "\n", -1).alias("lines"))
    kept = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "gone")
    left = F.array_join(F.transform(kept, lambda i: F.get("lines", i)), "\n")
    worded = F.size(F.filter("lines", lambda x: x.rlike(WORD)))
    out = {c: F.col("row").getField(c) for c in names}
    out[text_col] = F.when(F.col("gone").isNotNull(), left).otherwise(text)
    return both.select(*[v.alias(k) for k, v in out.items()], F.coalesce(F.when(F.col("lines").isNotNull(), worded), F.lit(0)).cast("long").alias("n_lines_"), F.coalesce(F.when(F.col("gone").isNotNull(), F.size("gone")), F.lit(0)).cast("long").alias("n_removed_"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents without later repeated runs of lines."""
    out = line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", F.col("n_lines_").alias("n_lines"), F.col("n_removed_").alias("n_removed"), F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


LINES_SQL = r"""
lines AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS k FROM {docs}),
worded AS (SELECT doc_id, line, k, row_number() OVER (PARTITION BY doc_id ORDER BY k) AS i FROM lines WHERE regexp_matches(line, '[^\x20\x09-\x0D]')),
pairs AS (SELECT doc_id, i, line, lead(line) OVER (PARTITION BY doc_id ORDER BY i) AS next_line FROM worded),
seen AS (SELECT doc_id, i, min((doc_id, i)) OVER (PARTITION BY line, next_line) AS first_at FROM pairs WHERE next_line IS NOT NULL),
gone AS (SELECT doc_id, i FROM seen WHERE first_at < (doc_id, i) UNION SELECT doc_id, i + 1 FROM seen WHERE first_at < (doc_id, i)),
marked AS (SELECT l.doc_id, l.line, l.k, w.i IS NOT NULL AS is_worded, g.i IS NOT NULL AS is_gone
           FROM lines l LEFT JOIN worded w USING (doc_id, k) LEFT JOIN gone g ON g.doc_id = w.doc_id AND g.i = w.i),
lined AS (SELECT doc_id, count(*) FILTER (is_worded) AS n_lines, count(*) FILTER (is_gone) AS n_removed,
                 coalesce(string_agg(line, chr(10) ORDER BY k) FILTER (NOT is_gone), '') AS text FROM marked GROUP BY doc_id)
"""
OP9_SQL = f"WITH {LINES_SQL.format(docs='documents').strip()} SELECT doc_id, n_lines, n_removed, sha256(text) AS kept_sha256 FROM lined"
