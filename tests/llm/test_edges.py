"""Nulls in any column, empty and very long texts, ties, repeated rows, empty tables, extra columns with clashing names."""

import pytest

from onepass.llm.decontam import contaminated_spans
from onepass.llm.embeddings import embedding_duplicates
from onepass.llm.linededup import dedup_lines
from onepass.llm.neardup import near_duplicates
from onepass.llm.packing import pack_documents
from onepass.llm.paragraphs import remove_paragraphs, repeated_paragraphs, without
from onepass.llm.quality import fit_quality, score_quality
from onepass.llm.substrings import remove_repeats
from onepass.llm.toxicity import fit_toxicity, score_toxicity
from onepass.llm.urlrules import judge_urls, label_urls, mine_rules

LINES = "\n".join(f"line {i} of a passage that is long enough to be one whole paragraph by the count of its words alone and then some more" for i in range(6))
LONG = " ".join(f"w{i % 977}x{i}" for i in range(40_000))
ROWS = [
    (1, LINES, "en", "a", 10),
    (1, LINES, "en", "a", 10),
    (2, None, None, None, None),
    (3, "", "en", "b", 0),
    (4, " \n\t ", "de", None, 4),
    (5, "one", "en", "a", 3),
    (None, LINES, None, "b", None),
    (7, LONG, "en", "a", len(LONG)),
    (8, "\n\n\n\n", "fr", "c", 4),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
CLASHES = ["id", "key", "n", "lo", "row_key", "component", "spans", "score", "tokens", "item_id", "_row_key", "_bits", "_kept", "row", "bits", "f", "late_id"]


@pytest.fixture(scope="module")
def odd(spark):
    from pyspark.sql import functions as F

    return spark.createDataFrame(ROWS, SCHEMA).withColumns({c: F.lit("clash") for c in CLASHES})


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def test_near_duplicates(odd, none):
    got = {(r.doc_id, r.n_shingles > 0): r for r in near_duplicates(odd).collect()}
    assert near_duplicates(odd).count() == len(ROWS)
    assert got[1, True].component_id == 1 and got[None, True].component_id == 1
    assert got[2, False].component_id == 2 and got[3, False].kept and got[5, True].n_shingles == 1
    assert near_duplicates(none).count() == 0


def test_line_dedup(odd, none):
    out = dedup_lines(odd)
    assert out.columns == [*odd.columns, "_n_lines", "_n_removed"] and out.count() == len(ROWS)
    got = {r.doc_id: r for r in out.collect()}
    assert got[None].text == LINES and got[1].text == "" and got[1]._n_removed == 6  # a null id comes first
    assert got[2].text is None and got[3].text == "" and got[7].text == LONG
    assert got[8]._n_removed == 4 and got[8].text == ""  # windows 2 and 3 repeat the first, and cover lines 1 to 4
    assert dedup_lines(none).count() == 0


def test_paragraphs(odd, none):
    found = repeated_paragraphs(odd)
    # The lines of LINES differ in one word of 24: near copies of each other, and of the other rows' lines.
    first = [r for r in found.collect() if r.first]
    assert {(r.keeper_doc_id, r.keeper_paragraph) for r in first} <= {(None, i) for i in range(6)} and first
    left = {r.doc_id: r.text for r in remove_paragraphs(odd, found).collect()}
    assert remove_paragraphs(odd, found).count() == len(ROWS) and left[1] == "" and left[7] == LONG
    assert repeated_paragraphs(none).count() == 0


def test_rows_that_share_an_id(spark):
    text = lambda k: " ".join(f"{k}v{i}" for i in range(40))
    docs = spark.createDataFrame([(1, text("a")), (1, text("b") + "\n" + text("a")), (1, text("c"))], "doc_id long, text string")
    left = sorted(r.text for r in remove_paragraphs(docs, repeated_paragraphs(docs)).collect())
    assert len(left) == 3 and text("c") in left and " ".join(left).count(text("a")) == 1


def test_passages_within_lines(spark):
    """Passages without sentence marks, at different places of long lines; short lines and short repeats stay."""
    import random

    rng = random.Random(6)
    fill = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(7)) for _ in range(n))
    passage, short = fill(60), fill(6)
    docs = [(k, f"{fill(30 + k)} {passage} {fill(20)}\n{short}\n{fill(5 + k)}") for k in range(6)] + [(9, fill(80))]
    df = spark.createDataFrame(docs, "doc_id long, text string")
    found = repeated_paragraphs(df)
    rows = found.collect()
    assert {r.doc_id for r in rows} == set(range(6)) and {r.doc_id for r in rows if not r.first} == set(range(1, 6))
    left = {r.doc_id: r.text for r in remove_paragraphs(df, found).collect()}
    assert left[0] == docs[0][1] and left[9] == docs[-1][1]
    for k in range(1, 6):
        gone = len(docs[k][1].split()) - len(left[k].split())
        assert 30 <= gone <= 62 and short in left[k] and set(docs[k][1].split()) - set(left[k].split()) <= set(passage.split())


def test_substrings(odd, none):
    got = {r.doc_id: r for r in remove_repeats(odd).collect()}
    n = len(LINES)
    assert remove_repeats(odd).count() == len(ROWS)
    assert (got[1].n_removed, got[None].n_removed, got[1].n_spans) == (n, n, 1)
    assert (got[2].n_bytes, got[3].n_bytes, got[7].n_removed) == (0, 0, 0)
    assert remove_repeats(none).count() == 0


def test_decontamination(spark, odd, none):
    items = spark.createDataFrame([(1, LINES.split("\n")[2]), (2, None), (3, ""), (4, "two words"), (None, "one")], "item_id long, text string")
    got = rows(contaminated_spans(odd, items))
    assert {(r[0], r[1]) for r in got} == {(1, 1), (None, 1), (5, None), (1, None), (None, None)}  # an item of one word is in every text that has it
    assert contaminated_spans(none, items).count() == 0
    assert contaminated_spans(odd, items.where("false")).count() == 0


def test_packing(odd, none):
    got = pack_documents(odd).collect()
    per = {}
    for r in got:
        per.setdefault(r.doc_id, []).append(r)
    assert [r.length for r in per[2]] == [1] and [r.length for r in per[3]] == [1] and len(per[7]) > 10
    assert len(per[1]) == 2 * len(per[None])
    assert pack_documents(none).count() == 0


def test_toxicity(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (5, 0), (7, 0), (2, 0)], "doc_id long, y int")
    model = fit_toxicity(odd, labels)
    out = score_toxicity(odd, model).collect()
    assert len(out) == len(ROWS) and all(0 <= r.score <= 1 for r in out)
    assert score_toxicity(odd, fit_toxicity(odd, labels.where("false"))).count() == len(ROWS)
    assert score_toxicity(odd, fit_toxicity(none, labels)).count() == len(ROWS)
    assert score_toxicity(none, model).count() == 0


def test_quality(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (5, 0), (7, 1), (2, 0), (3, 0), (None, 1), (4, None)], "doc_id long, quality int")
    model = fit_quality(odd, labels)
    out = score_quality(odd, model).collect()
    assert len(out) == len(ROWS) and all(0 <= r.score <= 1 for r in out)
    for few in (labels.where("quality = 1"), labels.where("false")):
        assert score_quality(odd, fit_quality(odd, few)).count() == len(ROWS)
    assert score_quality(none, fit_quality(none, labels)).count() == 0


def test_urls(spark):
    urls = [None, "", "no scheme/here", "http://", "HTTP://A.Example.COM/en/12?x#y", "http://example.com/en/7", "x://net/de/8#?", "ftp://b.example.net/de/81", "http://org?/es/", "http://notcom/en/", "http://com/en/"]
    pages = spark.createDataFrame([(i, u, "html") for i, u in enumerate(urls)], "page_id long, url string, host string")
    none = spark.createDataFrame([], "tokens array<string>, bad int")
    got = {r.page_id: r for r in judge_urls(pages, mine_rules(none)).collect()}
    assert len(got) == len(urls)
    assert [(got[i].host, got[i].path) for i in (0, 1, 2, 3)] == [("", "")] * 4
    assert (got[4].host, got[4].path, got[4].rule, got[4].verdict) == ("a.example.com", "/en/12", "com/en/", "block")
    assert (got[5].rule, got[5].verdict) == ("example.com/en/7", "allow")
    assert (got[6].rule, got[6].verdict) == ("net/de/", "allow")
    assert (got[7].rule, got[7].verdict) == ("example.net/de/8", "block")
    assert (got[8].host, got[8].rule) == ("org", None) and got[9].rule is None and got[10].rule == "com/en/"
    assert judge_urls(pages.where("false"), mine_rules(none)).count() == 0


def test_mined_rules_match_as_sets(spark):
    rows = [(i, f"http://{'casino' if i % 2 else 'news'}.site{i % 3}.org/{'win' if i % 4 == 1 else 'a'}/{i}") for i in range(400)]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    bad = spark.createDataFrame([(i, int(i % 4 == 1)) for i in range(400)], "page_id long, bad int")
    mined = mine_rules(label_urls(pages, bad), min_count=5)
    index = [set(r.antecedent) for r in mined.collect()]
    assert index and all(r.confidence >= 0.8 for r in mined.collect())
    got = {r.page_id: r.verdict for r in judge_urls(pages, mined, rules=[]).collect()}
    assert all((got[i] == "block") == (i % 4 == 1) for i in range(400))


def test_embeddings(spark):
    inf = float("inf")
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [0.0, 1.0]), (4, None), (5, [0.0, 0.0]), (6, [1.0, None]), (7, [inf, 0.0]), (8, [1.0]), (9, [1.0, 0.1]), (9, [1.0, 0.1]), (10, []), (None, [1.0, 0.0])]
    df = spark.createDataFrame([(a, v, "x") for a, v in rows], "vec_id long, embedding array<float>, unit string")
    got = {r.vec_id: r for r in embedding_duplicates(df).collect()}
    assert embedding_duplicates(df).count() == len(rows)
    assert (got[1].n_links, got[1].component_id, got[2].component_id, got[9].component_id) == (4, 1, 1, 1)
    for i in (3, 4, 5, 6, 7, 8, 10):
        assert (got[i].n_links, got[i].component_id, got[i].kept) == (0, i, True)
    assert embedding_duplicates(df.where("false")).count() == 0


def test_short_sentences_of_long_lines(spark):
    words = iter(range(10_000))
    sentence = lambda n: " ".join(f"w{next(words)}" for _ in range(n)) + ". "
    shared = [sentence(n) for n in (12, 4, 5, 6, 3, 14, 4, 11)]
    texts = {1: "".join([sentence(30), *shared]).strip(), 2: "".join([sentence(40), *shared, sentence(20)]).strip()}
    for text in texts.values():
        assert without(text, set()) == text  # segments together are the line
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    found = repeated_paragraphs(docs)
    left = {r.doc_id: r.text for r in remove_paragraphs(docs, found).collect()}
    assert left[1] == texts[1]
    # Whole segments go: what is left of the passage is less than a segment on either side, and a segment that is a near
    # copy takes the word or two with it in which it differs.
    gone, passage = set(texts[2].split()) - set(left[2].split()), set("".join(shared).split())
    assert len(gone & passage) >= 30 and len(gone - passage) <= 2


def test_long_lines_as_a_whole(spark):
    sentences = [" ".join(f"s{i}w{j}" for j in range(18)) for i in range(6)]
    line = ". ".join(sentences) + "."
    near = ". ".join(s.replace(f"s{i}w9", f"x{i}") if i in (1, 4) else s for i, s in enumerate(sentences)) + "."
    part = near.split(". ")[1]  # what only the near copy has, and a later line of its own
    other = " ".join(f"y{j}" for j in range(25))
    docs = spark.createDataFrame([(1, line), (2, near + "\n" + other), (3, other.replace("y24", "z") + "\n" + part + " and two")], "doc_id long, text string")
    found = repeated_paragraphs(docs)
    gone = {(r.doc_id, r.paragraph, r.segment, r.keeper_doc_id, r.keeper_paragraph) for r in found.where("not first").collect()}
    assert gone == {(2, 0, 0, 1, 0), (3, 0, 0, 2, 1)}
    left = {r.doc_id: r.text for r in remove_paragraphs(docs, found).collect()}
    assert left == {1: line, 2: other, 3: part + " and two"}
    # A line is not removed for its own part.
    long = " ".join(f"v{j}" for j in range(60)) + ". A tail."
    assert repeated_paragraphs(spark.createDataFrame([(1, long)], "doc_id long, text string")).where("not first").count() == 0


def test_embedding_pairs_across_many_cells(spark):
    import numpy as np

    from onepass.llm.embeddings import assign_cells

    rng = np.random.default_rng(3)
    unit = lambda v: v / np.linalg.norm(v, axis=1, keepdims=True)
    x = unit(rng.normal(size=(1500, 64)))
    side = rng.normal(size=x.shape)
    y = 0.9001 * x + np.sqrt(1 - 0.9001**2) * unit(side - (side * x).sum(axis=1, keepdims=True) * x)
    centres = unit(rng.normal(size=(1000, 64)))
    rows = [(i, bytearray(v.astype("<f8").tobytes()), 1) for i, v in enumerate(np.concatenate([x, y]))]
    got = {r.id: (r.home, set(r.probes)) for r in assign_cells(spark.createDataFrame(rows, "id long, unit binary, m long"), centres).collect()}
    met = [got[i][0] in got[i + len(x)][1] or got[i + len(x)][0] in got[i][1] for i in range(len(x))]
    assert all(met)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(np.concatenate([x, y]))], "vec_id long, embedding array<double>")
    links = {r.vec_id: r.n_links for r in embedding_duplicates(df, cell_rows=3, block=64).collect()}
    assert links == {i: 1 for i in range(2 * len(x))}


def test_passages_of_one_or_two_lines(spark):
    words = lambda name, n: " ".join(f"{name}{j}" for j in range(n))
    one, two, short = words("a", 50), words("b", 26) + "\n" + words("c", 24), words("d", 24) + "\n" + words("e", 25)
    texts = {1: one, 2: f"x\n{two}\ny\n{short}", 3: one, 4: f"p\n{one}\nq", 5: f"r\n{two}\ns", 6: two, 7: f"t\n{short}"}
    out = {r.doc_id: (r.text, r._n_removed) for r in dedup_lines(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert out == {1: (one, 0), 2: (texts[2], 0), 3: ("", 1), 4: ("p\nq", 1), 5: ("r\ns", 2), 6: ("", 2), 7: (texts[7], 0)}


def test_pipeline_stages(spark, odd, none, tmp_path):
    """Nulls, empty texts, shared ids, repeated rows, further columns and empty tables through every stage."""
    import corpus_pipeline as p
    from pyspark.sql import functions as F

    sf = str(tmp_path)
    spark.createDataFrame([(1, 1, 0), (3, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
    passage = " ".join(f"leak{i}" for i in range(30))
    spark.createDataFrame([(1, passage), (2, None)], "item_id long, text string").write.parquet(f"{sf}/benchmark.parquet")
    stages = [f for _, f in p.STAGES]
    for stage in stages:
        assert stage(spark, none, sf).count() == 0
    for stage in stages[:-1]:
        assert stage(spark, odd, sf).columns == p.COLUMNS
    twice = spark.createDataFrame([(None, passage), (None, "clean words of a text that nobody else has"), (7, f"before {passage} after"), (7, "the same id with another text altogether")], "doc_id long, text string")
    twice = twice.withColumns({"lang": F.lit("en"), "source": F.lit(None).cast("string"), "n_chars": F.length("text").cast("long"), "_group": F.lit(1), "f": F.lit(2)})
    assert sorted(r.text[:5] for r in stages[3](spark, twice, sf).collect()) == ["clean", "the s"]
    same = stages[2](spark, odd.unionByName(twice.withColumns({c: F.lit("clash") for c in CLASHES}).select(*odd.columns)), sf).collect()
    assert sum(r.text == LINES for r in same) == 1 and next(r.doc_id for r in same if r.text == LINES) == 1
    assert sum(r.doc_id == 7 for r in same) == 3 and sum(r.text is None for r in same) == 1
    packed = stages[4](spark, odd, sf).collect()
    assert {r.doc_id for r in packed} == {r[0] for r in ROWS}


def test_a_worker_remembers_for_one_stage_at_a_time():
    """Words of the stage before go as soon as another stage asks for its own."""
    import gc
    import weakref

    from onepass.llm.common import WordIds, worker_cache

    first = worker_cache("words", WordIds)
    assert worker_cache("words", WordIds) is first
    gone = weakref.ref(first)
    del first
    other = worker_cache(("tokens", "path"), WordIds)
    gc.collect()
    assert gone() is None and worker_cache(("tokens", "path"), WordIds) is other
