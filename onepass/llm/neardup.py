"""Near-duplicate documents by b-bit MinHash: classes of equal shingle sets, links between classes, components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch
from onepass.llm.minhash import Signer, candidate_sets, link_classes, sign_items, tune_bands, whole_text

ROWS = 6  # of a band, up to 10 million documents
MISS = 1e-5  # a pair at exactly the threshold shares no band with at most this probability


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, num: int = 80, den: int = 100, rows: int | None = None, miss: float = MISS, scratch: Scratch | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of `docs`.

    Words are runs of anything but the six ASCII white-space bytes, A-Z lowered; a text with fewer words than a shingle is
    one shingle; null texts and texts without words have none and link with nothing. Linked: den * |A and B| >= num * |A or B|.
    Ids must identify rows; rows that share an id and a text come out alike. Null ids come out with a null component.
    """
    scratch = scratch or Scratch(docs.sparkSession)
    if rows is None:
        rows = ROWS + 2 * max(0, len(str(docs.count())) - 7)  # longer bands for more documents, so chance collisions stay rare
    signer = Signer(tune_bands(num / den, miss, rows), rows)
    slim = docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text"))
    signed = scratch.table(sign_items(slim, whole_text, shingle, signer))
    grouped = signed.groupBy("c1", "c2").agg(F.min("doc_id").alias("id")).where("id is not null")
    # The signature of a class is that of its first member.
    first = signed.join(grouped, ["c1", "c2"]).where("doc_id = id").select("id", "c1", "c2", "n", "bands", "bits")
    linked = link_classes(first.dropDuplicates(["id", "c1", "c2"]), lambda wanted: candidate_sets(slim, whole_text, shingle, wanted), num, den, signer.bands * signer.rows, scratch)
    named = grouped.join(linked, "id", "left").select("c1", "c2", F.coalesce("component", "id").alias("component_id"))
    out = signed.select("doc_id", "n", "c1", "c2").join(named, ["c1", "c2"], "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", (F.col("doc_id") == F.col("component_id")).alias("kept"))


def op1_near_duplicates(spark, sf_dir: str) -> DataFrame:
    """Whole `documents`, 2-word shingles, similarity 0.8."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), shingle=2)


OP1_SQL = """
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS ws FROM documents
), s AS (
  SELECT DISTINCT doc_id, sh FROM (
    SELECT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) = 1 THEN [ws[1]] ELSE list_transform(range(1, len(ws)), lambda i: ws[i] || ' ' || ws[i + 1]) END) AS sh FROM w)
), n AS (
  SELECT w.doc_id, count(sh) AS n FROM w LEFT JOIN s USING (doc_id) GROUP BY w.doc_id
), inter AS (
  SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS i FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL
), links AS (
  SELECT x, y FROM inter JOIN n nx ON nx.doc_id = x JOIN n ny ON ny.doc_id = y WHERE 100 * i >= 80 * (nx.n + ny.n - i)
), reach(id, r) AS (
  SELECT doc_id, doc_id FROM n
  UNION
  SELECT reach.id, e.y FROM reach JOIN (SELECT x, y FROM links UNION ALL SELECT y, x FROM links) e ON e.x = reach.r
)
SELECT doc_id, n AS n_shingles, component_id, doc_id = component_id AS kept
FROM n JOIN (SELECT id AS doc_id, min(r) AS component_id FROM reach GROUP BY id) USING (doc_id)
"""
