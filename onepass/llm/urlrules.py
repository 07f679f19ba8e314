"""URL filters: mined association rules over URL tokens behind a list of explicit host and path rules.

`judge_urls` decides each URL by the longest explicit rule that fits; where none fits, by association rules that FP-growth
mined from labelled URLs and that passed support and confidence, found through an inverted index (token -> rules).
Null URLs and URLs without `://` have empty host and path, fit no rule, and are judged on no tokens (allow). Rows that
share an id are judged one by one. Where no mined rule passes (no labels, or labels that do not depend on the URL), all
that explicit rules leave open is allowed. Pages without a label teach nothing; of several labels of an id, bad wins.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, tasks

# Fixed values: (rule as host then path, verdict)
RULES = [
    ("com/en/", "block"),
    ("example.com/en/7", "allow"),
    ("net/de/", "allow"),
    ("example.net/de/8", "block"),
    ("org/es/", "block"),
]

SALTS = 32
LABEL = "label!bad"  # an item that no URL token equals: tokens begin with label=, seg= or depth=


def host_path(url: Column) -> tuple[Column, Column]:
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(F.substring(url, F.instr(url, "://") + 3, F.length(url)), "#", 1)).otherwise("")
    rest = F.coalesce(F.substring_index(rest, "?", 1), F.lit(""))
    host = F.substring_index(rest, "/", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.substring(rest, F.length(host) + 1, F.length(rest))


def tokens(host: Column, path: Column) -> Column:
    """Distinct tokens: each domain suffix, each host label, each path segment, path depth and digit-only shape."""
    labels = F.filter(F.split(host, r"\."), lambda x: x != "")
    segments = F.filter(F.split(path, "/"), lambda x: x != "")
    return F.array_distinct(
        F.concat(
            F.transform(labels, lambda x: F.concat(F.lit("label="), x)),
            F.transform(segments, lambda x: F.concat(F.lit("seg="), F.regexp_replace(F.lower(x), "[0-9]+", "0"))),
            F.when(F.size(segments) > 0, F.array(F.concat(F.lit("depth="), F.size(segments).cast("string")))).otherwise(F.array().cast("array<string>")),
        )
    )


def mine_rules(labelled: DataFrame, min_support: float = 0.002, min_confidence: float = 0.8, min_count: int = 10, partitions: int | None = None, scratch: Scratch | None = None) -> DataFrame:
    """(antecedent, confidence, support, n_bad) from `labelled(tokens array<string>, bad int)`; every rule that passes.

    FP-growth runs on baskets that carry the label as an item of its own; rules are the sets whose extension by the
    label is frequent (in `min_support` of the baskets, and in `min_count`) and confident. A rule is redundant, and goes,
    if a subset of it is at least as confident: sets are judged by size, each against the best of its subsets that are
    one token shorter, which carry the best of theirs.
    """
    from pyspark.ml.fpm import FPGrowth

    spark = labelled.sparkSession
    scratch = scratch or Scratch(spark)
    none = spark.createDataFrame([], "antecedent array<string>, confidence double, support double, n_bad long")
    baskets = scratch.table(labelled.select(F.when(F.col("bad") == 1, F.array_append("tokens", F.lit(LABEL))).otherwise(F.col("tokens")).alias("items")).where(F.size("items") > 0))
    n = baskets.count()
    if not n:
        return none
    support = min(1.0, max(min_support, min_count / n))
    model = FPGrowth(itemsCol="items", minSupport=support, minConfidence=min_confidence, numPartitions=partitions or tasks(spark)).fit(baskets)
    found = scratch.table(model.freqItemsets.select(F.array_sort("items").alias("items"), "freq"))
    bad = F.array_contains("items", LABEL)
    plain = found.where(~bad).select(F.col("items").alias("antecedent"), F.col("freq").alias("n_all"))
    hits = found.where(bad & (F.size("items") > 1)).select(F.array_remove("items", LABEL).alias("antecedent"), F.col("freq").alias("n_bad"))
    sets = scratch.table(hits.join(plain, "antecedent").select("antecedent", F.size("antecedent").alias("size"), (F.col("n_bad") / F.col("n_all")).alias("confidence"), (F.col("n_bad") / F.lit(float(n))).alias("support"), "n_bad"))
    longest = sets.agg(F.max("size")).head()[0] or 0
    kept, below = [none], None
    for size in range(1, longest + 1):
        own = sets.where(F.col("size") == size)
        if below is None:
            judged = own.withColumn("before", F.lit(0.0))
        else:
            shorter = own.select("antecedent", F.explode(F.transform("antecedent", lambda t: F.array_remove(F.col("antecedent"), t))).alias("subset"))
            before = shorter.join(below, "subset").groupBy("antecedent").agg(F.max("best").alias("before"))
            judged = own.join(before, "antecedent", "left").withColumn("before", F.coalesce("before", F.lit(0.0)))
        judged = scratch.table(judged)
        kept.append(judged.where((F.col("confidence") >= min_confidence) & (F.col("before") < F.col("confidence"))).select("antecedent", "confidence", "support", "n_bad"))
        below = judged.select(F.col("antecedent").alias("subset"), F.greatest("confidence", "before").alias("best"))
    out = kept[0]
    for rules in kept[1:]:
        out = out.union(rules)
    return scratch.table(out)


def judge_urls(pages: DataFrame, mined: DataFrame, id_col: str = "page_id", url_col: str = "url", rules: list[tuple[str, str]] | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict, mined_rule: explicit rules first (longest wins), then mined ones (the most
    confident, then the best supported, then the first by its tokens), else allow.

    Explicit rules are a fixed list, so they become one CASE expression, ordered by length; the rows that they decide are
    done where they are read. The rest is matched by distinct token sets: the sets meet the index (token -> rules) by
    token, whose join Spark broadcasts or shuffles by its size, and a rule fits when as many of its tokens are met as it
    has; the verdicts go back by 128 bits of a set's hash. One row comes out per input row, repeated ids included.
    """
    host, path = host_path(F.col("url"))
    rules = RULES if rules is None else rules
    base = pages.select(pages[id_col].alias("page_id"), pages[url_col].cast("string").alias("url")).select("page_id", host.alias("host"), path.alias("path"))
    rule, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for text, what in sorted(rules, key=lambda r: len(r[0])):
        want_host, _, want_path = text.partition("/")
        on_host = (F.col("host") == want_host) | F.col("host").endswith("." + want_host)
        fits = on_host & F.col("path").startswith("/" + want_path)
        rule, verdict = F.when(fits, F.lit(text)).otherwise(rule), F.when(fits, F.lit(what)).otherwise(verdict)
    base = base.withColumns({"rule": rule, "verdict": verdict})
    columns = ["page_id", "host", "path", "rule", "verdict"]
    ruled = base.where("rule is not null").select(*columns, F.lit(None).cast("array<string>").alias("mined_rule"))
    rank = F.struct((-F.col("confidence")).alias("c"), (-F.col("n_bad")).alias("n"), "antecedent")
    index = mined.select(F.size("antecedent").alias("need"), rank.alias("rank"), F.explode("antecedent").alias("token"))
    open_ = base.where("rule is null").select(*columns, tokens(F.col("host"), F.col("path")).alias("tokens"))
    open_ = open_.withColumns({"t1": F.xxhash64("tokens"), "t2": F.xxhash64(F.lit("second"), "tokens")})
    found = (
        open_.select("t1", "t2", "tokens").dropDuplicates(["t1", "t2"])
        .select("t1", "t2", F.explode("tokens").alias("token"))
        .join(index, "token")
        .groupBy("t1", "t2", "rank", "need").agg(F.count("*").alias("met"))
        .where("met = need")
        .groupBy("t1", "t2").agg(F.min("rank").alias("rank"))
    )
    # A hot host's pages have one token set: they are dealt out, and each verdict is sent to every part.
    salts = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))
    open_ = open_.withColumn("salt", F.pmod(F.xxhash64("page_id", "path"), F.lit(SALTS)).cast("int"))
    out = open_.join(found.select("*", salts.alias("salt")), ["t1", "t2", "salt"], "left").select("page_id", "host", "path", "rule", F.when(F.col("rank").isNotNull(), "block").otherwise("allow").alias("verdict"), F.col("rank.antecedent").alias("mined_rule"))
    return ruled.unionByName(out)


def label_urls(pages: DataFrame, bad_ids: DataFrame) -> DataFrame:
    """(tokens, bad) of the pages with a label in `bad_ids(page_id, bad)`; a page whose id comes several times counts as often."""
    host, path = host_path(F.col("url"))
    base = pages.select("page_id", host.alias("host"), path.alias("path")).join(bad_ids.where("bad is not null"), "page_id")
    return base.select(tokens(F.col("host"), F.col("path")).alias("tokens"), "bad")


def op5_url_filters(spark, sf_dir: str) -> DataFrame:
    """Rules of `RULES`, then rules mined from the pages whose id has a label (bad: quality 0 or toxic 1)."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    bad = labels.groupBy(F.col("doc_id").alias("page_id")).agg(F.max(F.when((F.col("quality") == 0) | (F.col("toxic") == 1), 1).otherwise(0)).alias("bad"))
    return judge_urls(pages, mine_rules(label_urls(pages, bad))).select("page_id", "host", "path", "rule", "verdict")


_FITS = " ".join(
    f"WHEN (host = '{r.partition('/')[0]}' OR ends_with(host, '.{r.partition('/')[0]}')) AND starts_with(path, '/{r.partition('/')[2]}') THEN '{r}'"
    for r, _ in sorted(RULES, key=lambda r: -len(r[0]))
)
OP5_SQL = f"""
WITH rest AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN regexp_extract(substr(url, instr(url, '://') + 3), '^[^?#]*') ELSE '' END AS r FROM pages
), urls AS (
  SELECT page_id, translate(split_part(r, '/', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host, substr(r, length(split_part(r, '/', 1)) + 1) AS path FROM rest
), parts AS (
  SELECT *, list_filter(string_split(host, '.'), lambda x: x <> '') AS ls, list_filter(string_split(path, '/'), lambda x: x <> '') AS ps FROM urls
), sets AS (
  SELECT page_id, host, path, CASE {_FITS} END AS rule, list_distinct(list_concat(list_concat(
    list_transform(ls, lambda x: 'label=' || x), list_transform(ps, lambda x: 'seg=' || regexp_replace(lower(x), '[0-9]+', '0', 'g'))),
    CASE WHEN len(ps) > 0 THEN ['depth=' || len(ps)] ELSE [] END)) AS tokens
  FROM parts
), bad AS (
  SELECT doc_id AS page_id, max(CASE WHEN quality = 0 OR toxic = 1 THEN 1 ELSE 0 END) AS bad FROM labels GROUP BY doc_id
), baskets AS (
  SELECT row_number() OVER () AS b, tokens, bad FROM sets JOIN bad USING (page_id) WHERE len(tokens) > 0 OR bad = 1
), least AS (
  SELECT ceil(greatest(0.002::DOUBLE, 10::DOUBLE / count(*)) * count(*)) AS n FROM baskets
), subsets AS (
  SELECT b, bad, list_sort(list_filter(tokens, lambda x, i: (mask >> (i - 1)) & 1 = 1)) AS items
  FROM (SELECT b, bad, tokens, unnest(range(1, CAST(1 << len(tokens) AS BIGINT))) AS mask FROM baskets)
), counted AS (
  SELECT items, count(*) AS n_all, sum(bad) AS n_bad, sum(bad) / count(*) AS confidence FROM subsets GROUP BY items HAVING sum(bad) >= (SELECT n FROM least)
), mined AS (
  SELECT items FROM counted r WHERE confidence >= 0.8 AND NOT EXISTS (
    SELECT 1 FROM counted s WHERE len(s.items) < len(r.items) AND list_has_all(r.items, s.items) AND s.confidence >= r.confidence)
)
SELECT page_id, host, path, rule, CASE rule {" ".join(f"WHEN '{r}' THEN '{v}'" for r, v in RULES)}
  ELSE CASE WHEN EXISTS (SELECT 1 FROM mined WHERE list_has_all(sets.tokens, mined.items)) THEN 'block' ELSE 'allow' END END AS verdict
FROM sets
"""
