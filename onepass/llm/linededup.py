"""Line dedup by winnowing over line hashes, with DataFrame functions alone.

A document is its list of lines (text split at line feeds). A run of `RUN` = GRAM + WINDOW - 1 consecutive lines that
also stands at an earlier place, in the order of (doc_id, place), is a later copy, and every line that some later copy
covers is deleted. All places are judged on the input, so the first copy of anything stays. How it is found:

1. hash lines, and hash every GRAM consecutive line hashes;
2. winnow: in each window of WINDOW such hashes select the smallest (the last one on ties), so that equal runs of RUN
   lines are sure to share a selected fingerprint at the same place within them;
3. join the places of fingerprints that occur more than once;
4. extend each place both ways by the lines around it, to every run of RUN lines that selected it; equal runs meet by
   a hash of all their lines, their first place is a minimum, and the others are later copies; overlapping ones merge.

Shorter runs count by their words: one line, or two consecutive ones, of `PASSAGE_WORDS` words or more (white space
between) is a fingerprint of its own and a later copy by the same rule.

Only counts and minima are taken over a fingerprint or a run, never its list of places, so one copied by a third of all
rows costs no more than its rows. Null texts are empty; a document with fewer than RUN lines loses passages of that kind only;
rows with the same doc_id and text are one document (each gets the same result); a null doc_id comes first in the order.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

GRAM = 2
WINDOW = 2
RUN = GRAM + WINDOW - 1
PASSAGE_WORDS = 50


def line_hashes(text: Column) -> Column:
    return F.transform(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: F.xxhash64(x))


def _places(n: Column) -> Column:
    """0 .. n - 1, empty where n <= 0."""
    return F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))


def _let(value: Column, body) -> Column:
    """body(value), where the value is computed once, however often the body names it and in whatever lambda."""
    return F.get(F.transform(F.array(value), body), 0)


def line_fingerprints(docs: DataFrame, gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """Winnowed fingerprints: doc_id, row_key, at (line of the gram), fp, near (the line hashes from WINDOW - 1 lines
    before the gram to WINDOW - 1 after it), lo and hi (the runs, by first line, that chose it).

    All of a document's are made in one walk over its lines and exploded as they are: nothing of a document's length
    stands behind the explode, so the work is linear in its lines."""

    def chosen(g: Column, i: Column) -> Column:
        best, at = F.get(g, i), i
        for j in range(1, window):
            x = F.get(g, i + j)
            at, best = F.when(x <= best, i + j).otherwise(at), F.least(best, x)
        return at

    def fingerprint(h: Column, g: Column, c: Column, heads: Column, k: Column) -> Column:
        ends = F.struct(F.get(heads, k).alias("lo"), (F.coalesce(F.get(heads, k + 1), F.size(c)) - 1).alias("hi"))
        near = lambda e: F.slice(h, e["lo"] + 1, e["hi"] - e["lo"] + gram + window - 1)
        return _let(ends, lambda e: _let(F.get(c, e["lo"]), lambda at: F.struct(at.alias("at"), e["lo"].alias("lo"), e["hi"].alias("hi"), F.get(g, at).alias("fp"), near(e).alias("near"))))

    grams = lambda h: F.transform(_places(F.size(h) - (gram - 1)), lambda i: F.xxhash64(*[F.get(h, i + j) for j in range(gram)]))
    choices = lambda g: F.transform(_places(F.size(g) - (window - 1)), lambda i: chosen(g, i))
    # Runs that chose the same gram stand side by side: the first of them is where the choice changes.
    changes = lambda c: F.filter(_places(F.size(c)), lambda i: (i == 0) | (F.get(c, i) != F.get(c, i - 1)))
    every = _let(
        line_hashes(F.col("text")),
        lambda h: _let(grams(h), lambda g: _let(choices(g), lambda c: _let(changes(c), lambda heads: F.transform(_places(F.size(heads)), lambda k: fingerprint(h, g, c, heads, k))))),
    )
    return docs.select("doc_id", "row_key", F.explode(every).alias("f")).select("doc_id", "row_key", "f.at", "f.lo", "f.hi", "f.fp", "f.near")


def passages(docs: DataFrame, words: int = PASSAGE_WORDS) -> DataFrame:
    """(doc_id, row_key, line, length, r1, r2): runs of one line, or of two that are not both passages, of `words` words or more."""
    count = lambda text: F.transform(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: F.regexp_count(x, F.lit(r"[^\x20\x09-\x0D]+")))

    def runs(h: Column, w: Column) -> Column:
        one = lambda i: F.get(w, i) >= words
        two = lambda i: (F.get(w, i) + F.get(w, i + 1) >= words) & ~(one(i) & one(i + 1))

        def start(keep, length: int) -> Column:
            at = F.filter(_places(F.size(w) - (length - 1)), keep)
            return F.transform(at, lambda i: _let(F.slice(h, i + 1, length), lambda near: F.struct(i.alias("line"), F.lit(length).alias("length"), F.xxhash64(near).alias("r1"), F.hash(near).alias("r2"))))

        return F.concat(start(one, 1), start(two, 2))

    every = _let(line_hashes(F.col("text")), lambda h: _let(count(F.col("text")), lambda w: runs(h, w)))
    return docs.select("doc_id", "row_key", F.explode(every).alias("p")).select("doc_id", "row_key", "p.line", "p.length", "p.r1", "p.r2")


def later_runs(docs: DataFrame, gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """(doc_id, row_key, line, length): first lines of the runs that are later copies and their numbers of lines, for
    `docs(doc_id, row_key, text)`; doc_id and row_key together name a document."""
    run = gram + window - 1
    fps = line_fingerprints(docs, gram, window)
    often = fps.groupBy("fp").agg(F.count("*").alias("n")).where("n > 1").select("fp")
    near = fps.join(often, "fp")
    steps = F.sequence(F.lit(0), F.col("hi") - F.col("lo"))
    runs = near.select("doc_id", "row_key", "lo", "near", F.explode(steps).alias("j")).select(
        "doc_id",
        "row_key",
        (F.col("lo") + F.col("j")).alias("line"),
        F.lit(run).alias("length"),
        F.xxhash64(*[F.get("near", F.col("j") + i) for i in range(run)]).alias("r1"),
        F.hash(*[F.get("near", F.col("j") + i) for i in range(run)]).alias("r2"),
    )
    runs = runs.unionByName(passages(docs))
    first = runs.groupBy("r1", "r2", "length").agg(F.min(F.struct("doc_id", "row_key", "line")).alias("first"), F.count("*").alias("n")).where("n > 1").select("r1", "r2", "length", "first")
    is_first = F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("row_key") == F.col("first.row_key")) & (F.col("line") == F.col("first.line"))
    return runs.join(first, ["r1", "r2", "length"]).where(~is_first).select("doc_id", "row_key", "line", "length")


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", gram: int = GRAM, window: int = WINDOW) -> DataFrame:
    """`docs` with its own columns, its text without the deleted lines, and n_lines, n_removed (named `_n_lines`, `_n_removed`).

    Deleted lines travel as bits, 32 lines to a word, so a document of very many lines is filtered in one walk. The
    columns of `docs` travel as one struct, so none of their names matters.
    """
    own = lambda c: F.col("row").getField(c)
    keyed = docs.select(F.struct(*[docs[f"`{c}`"] for c in docs.columns]).alias("row"))
    keyed = keyed.select("row", own(id_col).alias("doc_id"), F.xxhash64(own(text_col)).alias("row_key"), own(text_col).alias("text"))
    late = later_runs(keyed.select("doc_id", "row_key", "text"), gram, window).select("doc_id", "row_key", F.explode(F.sequence("line", F.col("line") + F.col("length") - 1)).alias("line"))
    words = late.groupBy("doc_id", "row_key", F.floor(F.col("line") / 32).cast("int").alias("word")).agg(F.expr("bit_or(shiftleft(1, line % 32))").alias("bits"))
    packed = words.groupBy(F.col("doc_id").alias("late_id"), F.col("row_key").alias("late_key")).agg(F.map_from_entries(F.collect_list(F.struct("word", "bits"))).alias("m"), F.max("word").alias("top"))
    packed = packed.select("late_id", "late_key", F.transform(F.sequence(F.lit(0), "top"), lambda i: F.coalesce(F.element_at("m", i), F.lit(0))).alias("bits"))
    out = keyed.drop("text").join(packed, (F.col("row_key") == F.col("late_key")) & F.col("doc_id").eqNullSafe(F.col("late_id")), "left")
    lines = F.split(F.coalesce(own(text_col), F.lit("")), "\n")
    kept = F.filter(lines, lambda x, i: F.coalesce(_bit(i), F.lit(0)) == 0)
    out = out.select("row", F.size(lines).alias("n_lines"), F.when(F.col("bits").isNotNull(), kept).alias("kept"))
    text = F.when(F.col("kept").isNull(), own(text_col)).otherwise(F.array_join("kept", "\n"))
    removed = F.when(F.col("kept").isNull(), F.lit(0)).otherwise(F.col("n_lines") - F.size("kept"))
    return out.select(*[(text if c == text_col else own(c)).alias(c) for c in docs.columns], F.col("n_lines").alias("_n_lines"), removed.alias("_n_removed"))


def _bit(i: Column) -> Column:
    word = F.get("bits", F.floor(i / 32).cast("int"))
    return F.call_function("shiftright", word, (i % 32).cast("int")).bitwiseAND(1)


def op9_line_dedup(spark, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed and the MD5 of the text that is left, for every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = dedup_lines(docs)
    return out.select("doc_id", F.col("_n_lines").cast("long").alias("n_lines"), F.col("_n_removed").cast("long").alias("n_removed"), F.md5(F.coalesce("text", F.lit(""))).alias("text_md5"))


OP9_SQL = f"""
WITH lines AS (
  SELECT doc_id, ls, list_transform(ls, lambda x: len(regexp_extract_all(x, '[^\\x20\\x09-\\x0D]+'))) AS ws
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents)
), places AS (
  SELECT doc_id, ls, ws, unnest(range(0, len(ls))) AS i FROM lines
), runs AS (
  SELECT doc_id, i, {RUN} AS n, ls[i + 1 : i + {RUN}] AS run FROM places WHERE i + {RUN} <= len(ls)
  UNION ALL
  SELECT doc_id, i, 1, ls[i + 1 : i + 1] FROM places WHERE ws[i + 1] >= {PASSAGE_WORDS}
  UNION ALL
  SELECT doc_id, i, 2, ls[i + 1 : i + 2] FROM places
  WHERE i + 2 <= len(ls) AND ws[i + 1] + ws[i + 2] >= {PASSAGE_WORDS} AND least(ws[i + 1], ws[i + 2]) < {PASSAGE_WORDS}
), later AS (
  SELECT doc_id, i, n FROM (SELECT doc_id, i, n, row_number() OVER (PARTITION BY run ORDER BY doc_id, i) AS k FROM runs) WHERE k > 1
), gone AS (
  SELECT DISTINCT doc_id, unnest(range(i, i + n)) AS line FROM later
), each AS (
  SELECT doc_id, i AS line, ls[i + 1] AS l FROM places
), left_over AS (
  SELECT doc_id, count(*) AS n_kept, string_agg(l, chr(10) ORDER BY line) AS kept
  FROM each WHERE (doc_id, line) NOT IN (SELECT doc_id, line FROM gone) GROUP BY doc_id
)
SELECT doc_id, CAST(len(ls) AS BIGINT) AS n_lines, CAST(len(ls) - coalesce(n_kept, 0) AS BIGINT) AS n_removed, md5(coalesce(kept, '')) AS text_md5
FROM lines LEFT JOIN left_over USING (doc_id)
"""
