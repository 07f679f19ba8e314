"""Operators against plain versions on whole small tables."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest
from conftest import same

from onepass.llm import minhash, substrings
from onepass.llm.common import Scratch, WordIds, components, shingle_set, shingle_sets, word_hashes
from onepass.llm.decontam import contaminated_spans
from onepass.llm.embeddings import embedding_duplicates
from onepass.llm.linededup import dedup_lines
from onepass.llm.neardup import near_duplicates
from onepass.llm.packing import ChunkTokens, Tournament, first_fit_decreasing
from onepass.llm.queries import oracle_sql, queries
from onepass.llm.urlrules import judge_urls, label_urls, mine_rules


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_sql(name, spark, sf, duck):
    assert same(queries()[name](spark, sf).toPandas(), duck.execute(oracle_sql()[name]).df())


def roots(n, edges):
    up = list(range(n))

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in edges:
        a, b = sorted((top(a), top(b)))
        up[b] = a
    return [top(i) for i in range(n)]


def test_components(spark, monkeypatch):
    import onepass.llm.common as common

    rng = random.Random(0)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(300, 340)]
    want = roots(341, edges)
    df = spark.createDataFrame([(int(a), int(b)) for a, b in edges], "src long, dst long")
    for bound in (1_000_000, 20, 0):
        monkeypatch.setattr(common, "ONE_TASK_EDGES", bound)
        got = {r.id: r.component for r in components(df, Scratch(spark)).collect()}
        assert got == {i: want[i] for e in edges if e[0] != e[1] for i in e}


def test_shingle_sets_equal_one_by_one():
    rng = random.Random(1)
    texts = [" ".join(rng.choice("ab c d") for _ in range(rng.randrange(9))).encode() for _ in range(200)]
    for k in (1, 2, 5):
        kept, flat, ends = shingle_sets(texts, k, WordIds(), 0)
        assert len(kept) == 200
        for i, t in enumerate(texts):
            assert np.array_equal(flat[ends[i] : ends[i + 1]], shingle_set(word_hashes(t, WordIds()), k))


def jaccard_components(sets):
    keys = list(sets)
    links = [(i, j) for i in range(len(keys)) for j in range(i) if sets[keys[i]] and sets[keys[j]] and 100 * len(sets[keys[i]] & sets[keys[j]]) >= 80 * len(sets[keys[i]] | sets[keys[j]])]
    return {keys[i]: keys[r] for i, r in enumerate(roots(len(keys), links))}


def test_a_crowd_of_near_copies(spark, monkeypatch):
    """Variants around the threshold, many in each bucket, in several blocks."""
    monkeypatch.setattr(minhash, "OUTSIDE_BLOCK", 7)
    monkeypatch.setattr(minhash, "MEMBER_BLOCK", 11)
    rng = random.Random(4)
    base = [f"w{i}" for i in range(80)]
    docs = []
    for i in range(90):
        words = list(base)
        for _ in range(rng.randrange(12)):
            words[rng.randrange(80)] = f"x{rng.randrange(60)}"
        docs.append((i, " ".join(words)))
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame(docs, "doc_id long, text string"), shingle=2).collect()}
    want = jaccard_components({i: {tuple(t.split()[k : k + 2]) for k in range(79)} for i, t in docs})
    assert got == want and len(set(want.values())) > 3


def test_estimate_is_close():
    signer = minhash.Signer(42, 6)
    rng = np.random.default_rng(0)
    a = np.unique(rng.integers(0, 1 << 63, 1000, dtype=np.int64)).astype(np.uint64)
    for share in (0.5, 0.8, 0.95):
        b = np.unique(np.concatenate([a[: int(len(a) * share)], rng.integers(0, 1 << 63, int(len(a) * (1 - share)), dtype=np.int64).astype(np.uint64)]))
        exact = len(np.intersect1d(a, b)) / len(np.union1d(a, b))
        m = signer.minima(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]))
        _, bits = signer.keys_and_bits(m)
        x = bits.view(np.uint64)
        differ = sum(bin(int(x[0, i] ^ x[1, i]) | int(x[0, i + 4] ^ x[1, i + 4])).count("1") for i in range(4))
        assert abs(((1 - differ / 252) - 0.25) / 0.75 - exact) < 0.12
    assert minhash.tune_bands(0.8, 1e-5, 6) == 38


@pytest.mark.parametrize("bands,rows,lost", [(38, 6, 1), (8, 2, 6)])
def test_bands_find_pairs_near_the_threshold(bands, rows, lost):
    """Recall measured: of 2000 pairs of sets with similarities of 0.80 to 0.82, how many share no band."""
    rng = np.random.default_rng(12)
    signer = minhash.Signer(bands, rows)
    flat, ends = [], [0]
    for _ in range(2000):
        n = int(rng.integers(40, 200))
        x = rng.integers(0, 1 << 63, n + n // 4, dtype=np.int64).astype(np.uint64)
        both = int(np.ceil(0.8 * n))
        rest = n - both  # of the union, dealt to the two sides
        for own in (x[both : both + rest // 2], x[both + rest // 2 : n]):
            flat.append(np.concatenate([x[:both], own]))
            ends.append(ends[-1] + len(flat[-1]))
    keys = signer.band_keys(signer.minima(np.concatenate(flat), np.array(ends)))
    missed = int((~(keys[::2] == keys[1::2]).any(axis=1)).sum())
    assert missed <= lost


def repeats(pieces, length):
    seen = Counter(p[i : i + length] for p in pieces for i in range(len(p) - length + 1))
    return [[i for i in range(len(p) - length + 1) if seen[p[i : i + length]] > 1] for p in pieces]


def test_induced_sorting(monkeypatch, tmp_path):
    rng = random.Random(2)
    for trial in range(400):
        length = rng.choice([1, 2, 3, 8, 9, 17, 30])
        alphabet = rng.choice([b"a", b"ab", b"abcdefgh", bytes(range(250))])
        base = [bytes(rng.choice(alphabet) for _ in range(rng.randint(0, 60))) for _ in range(3)]
        pieces = [b"".join(rng.choice(base)[rng.randint(0, 20) : rng.randint(20, 60)] for _ in range(rng.randint(0, 3))) for _ in range(rng.randint(0, 6))]
        monkeypatch.setattr(substrings, "BLOCK", rng.choice([4, 16, 1 << 16]))
        got = substrings.repeated_starts(pieces, length, rng.choice([50, 500, 1 << 30]), str(tmp_path))
        assert [g.tolist() for g in got] == repeats(pieces, length)
    assert not list(tmp_path.iterdir())  # queues leave no files


def test_substring_query(spark, sf):
    docs = {r.doc_id: (r.text or "").encode() for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    at = dict(zip(docs, repeats(list(docs.values()), 200)))
    for r in queries()["op7_suffix_array_dedup"](spark, sf).collect():
        gone = np.zeros(len(docs[r.doc_id]), bool)
        for i in at[r.doc_id]:
            gone[i : i + 200] = True
        left = bytes(np.frombuffer(docs[r.doc_id], np.uint8)[~gone])
        assert (r.n_bytes, r.n_removed, r.kept_sha256) == (len(gone), int(gone.sum()), hashlib.sha256(left).hexdigest())


@pytest.mark.parametrize("limit,shard", [(2_000, 100), (1 << 30, 3_000), (3_000, 1 << 30)])
def test_substrings_on_disk_and_split_keys(spark, limit, shard):
    """Queues whose memory is far below a shard's tuples, and keys that are split at so many bytes: the same bytes go."""
    rng = random.Random(8)
    common = "".join(rng.choice("abcdefgh ") for _ in range(90))
    docs = []
    for i in range(60):
        # One passage in every text with other words around it: one key with many classes.
        parts = ["".join(rng.choice("abcdefgh ") for _ in range(rng.randint(0, 150))) + common for _ in range(rng.randint(1, 3))]
        docs.append((i, "".join(parts)))
    docs += [(100, docs[0][1]), (101, "x" * 700), (102, docs[5][1][20:] + "tail")]
    want = repeats([t.encode() for _, t in docs], 200)
    scratch = Scratch(spark)
    got = {r.doc_id: r for r in substrings.remove_repeats(spark.createDataFrame(docs, "doc_id long, text string"), keep_bytes=True, scratch=scratch, limit=limit, shard_bytes=shard).collect()}
    queues = Path(scratch.root.removeprefix("file:")) / "queues"
    assert queues.is_dir() == (limit < 1 << 30) and not (queues.is_dir() and list(queues.iterdir()))  # spilled, and removed
    for (i, t), at in zip(docs, want):
        gone = np.zeros(len(t), bool)
        for a in at:
            gone[a : a + 200] = True
        assert got[i].kept == bytes(np.frombuffer(t.encode(), np.uint8)[~gone])
    assert sum(len(x) for x in want) > 100


def test_finer_keys_agree():
    """Equal strings have equal finer keys, wherever they stand."""
    rng = random.Random(9)
    core = bytes(rng.choice(b"abcd") for _ in range(500))
    texts = [bytes(rng.choice(b"abcd") for _ in range(rng.randrange(90))) + core[rng.randrange(50) :] + bytes(rng.choice(b"ab") for _ in range(99)) for _ in range(6)]
    seen = {}
    for t in texts:
        key, first, last, _ = substrings.stretches(t)
        for k, a, b in zip(key.tolist(), first.tolist(), last.tolist()):
            found = substrings.finer(t, a, b)
            assert [x for _, lo, hi in found for x in range(lo, hi + 1)] == list(range(a, b + 1))
            for fine, lo, hi in found:
                for i in range(lo, hi + 1):
                    assert seen.setdefault(t[i : i + 200], (k, fine)) == (k, fine)


def test_shared_passages_are_found(spark, sf):
    """Every document that shares a run of over 50 words with another is named; it is compared with all runs."""
    sf = sf.replace("sf0.001", "sf0.01")
    seen = defaultdict(set)
    for r in spark.read.parquet(f"{sf}/documents.parquet").collect():
        words = (r.text or "").lower().split()
        for i in range(len(words) - 50):
            seen[hash(tuple(words[i : i + 51]))].add(r.doc_id)
    planted = {d for docs in seen.values() if len(docs) > 1 for d in docs}
    named = {r.doc_id for r in queries()["op4_paragraph_dedup"](spark, sf).select("doc_id").distinct().collect()}
    assert len(planted) > 100 and len(planted & named) >= 0.97 * len(planted)


def test_line_dedup_on_random_lines(spark):
    rng = random.Random(5)
    docs = [(i, "\n".join(rng.choice("abc") for _ in range(rng.randrange(40)))) for i in range(40)]
    seen, want = set(), {}
    for i, t in docs:
        lines, gone = t.split("\n"), set()
        for j in range(len(lines) - 2):
            run = tuple(lines[j : j + 3])
            if run in seen:
                gone |= {j, j + 1, j + 2}
            seen.add(run)
        want[i] = "\n".join(x for j, x in enumerate(lines) if j not in gone)
    got = {r.doc_id: r.text for r in dedup_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == want


def test_line_dedup_of_a_very_long_document(spark):
    """Work is linear in the lines of a document: 50,000 lines, half of them a copy of the other half."""
    import time

    half = [f"line {i * 7919 % 25_000} of the text" for i in range(25_000)]
    df = spark.createDataFrame([(1, "\n".join(half + half)), (2, None)], "doc_id long, text string")
    begun = time.time()
    got = {r.doc_id: r for r in dedup_lines(df).collect()}
    assert got[1].text == "\n".join(half) and got[1]._n_removed == 25_000 and got[2].text is None
    assert time.time() - begun < 60


def test_line_dedup_is_native(spark, sf):
    from onepass.plans.costs import plan_facts

    assert plan_facts(queries()["op9_line_dedup"](spark, sf))["python"] == 0


def test_tournament_is_first_fit():
    rng = random.Random(0)
    sizes = [rng.randint(1, 100) for _ in range(300)]
    room, want = [], []
    for i in sorted(range(300), key=lambda i: -sizes[i]):
        for b, left in enumerate(room):
            if left >= sizes[i]:
                break
        else:
            room.append(100)
            b = len(room) - 1
        want.append((i, b))
        room[b] -= sizes[i]
    got = first_fit_decreasing(sizes, 100)
    assert [(i, got[i][0]) for i, _ in want] == want
    tree = Tournament(3, 10)
    assert [tree.take(x) for x in (7, 5, 3, 5)] == [(0, 10), (1, 10), (0, 3), (1, 5)]


def test_packing_round_trip(spark, sf):
    from onepass import _tokenizer_assets
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    docs = {r.doc_id: [*plain.encode(r.text or "", add_special_tokens=False).ids, 1] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got, by_sequence = defaultdict(list), defaultdict(list)
    for r in queries()["op2_packing"](spark, sf).collect():
        ids = docs[r.doc_id]
        assert r.doc_tokens == len(ids)
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes())
        got[r.doc_id].append((r.start, r.length))
        by_sequence[r.sequence_id].append((r.offset, r.length, r.padded_to))
    for i, ids in docs.items():
        at = 0
        for start, length in sorted(got[i]):
            assert start == at
            at += length
        assert at == len(ids)
    stored = 0
    for parts in by_sequence.values():
        at = 0
        for offset, length, padded in sorted(parts):
            assert offset == at
            at += length
        assert at <= padded <= 2048
        stored += padded
    assert sum(map(len, docs.values())) / stored > 0.97


def test_chunks_equal_whole_texts():
    from onepass import _tokenizer_assets

    c = ChunkTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    for x in ["", "a", "İstanbul Σίσυφος ΣΑΣ", " <|endoftext|> don't I'll's 12ab!? \x1c x\xa0y\u2003z é ́a", "ﬁ Å Ⅷ x.", "naïve.. a.b. c,d;", "word. word! word"]:
        assert np.array(c.tokenizer.encode(x, add_special_tokens=False).ids, "<u4").tobytes() == c.encode([x])[0]


def test_a_packing_worker_stays_small():
    """Two workers and a JVM of 1800 MB of heap share an executor of 3000 MB; tokens of many rare words must fit beside it."""
    import subprocess
    import sys
    from pathlib import Path

    code = """
import itertools, re
from onepass import _tokenizer_assets
from onepass.llm.packing import ChunkTokens

def anonymous():
    return sum(map(int, re.findall(r"\\nPss_(?:Anon|Shmem):\\s+(\\d+)", open("/proc/self/smaps_rollup").read()))) / 1024

c = ChunkTokens(_tokenizer_assets.path("word_bpe_49k.json"))
before = anonymous()
words = map("".join, itertools.product("abcdefghij", repeat=6))
for at in range(60):
    some = list(itertools.islice(words, 5_000))
    c.encode([" ".join(w + end for w in some for end in ("", *".,!?;:"))])
print("MB", anonymous() - before)
"""
    said = subprocess.run([sys.executable, "-c", code], cwd=Path(__file__).parents[2], capture_output=True, text=True, check=True).stdout
    assert float(said.split("MB")[1]) < 150


def test_remembered_chunks_grow_old_and_young_again(monkeypatch):
    from onepass import _tokenizer_assets

    from onepass.llm import packing

    monkeypatch.setattr(packing, "TOKEN_CACHE", 5)
    c = ChunkTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    rng = random.Random(4)
    for _ in range(200):
        x = " ".join(rng.choice(["one", "two", "one.", "two.", "Three", "four!", "a.b", "#1", "\x1c", "é.", "x" * 90, "x" * 89 + "."]) for _ in range(rng.randrange(6)))
        assert np.array(c.tokenizer.encode(x, add_special_tokens=False).ids, "<u4").tobytes() == c.encode([x])[0]


def test_words_in_other_cases_and_beside_marks_are_learned_once():
    """What costs most in packing is the tokenizer's work on new chunks: those of known words and marks are not new."""
    from onepass import _tokenizer_assets

    c = ChunkTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    x = " ".join(w + end for w in ("über", "Über", "THERE", "there", "There") for end in ("", ".", ",", "!", "-7"))
    assert np.array(c.tokenizer.encode(x, add_special_tokens=False).ids, "<u4").tobytes() == c.encode([x])[0]
    assert c.table.words == 7 and not c.young  # über there . , ! - 7


def test_table_of_words_equals_the_tokenizer(monkeypatch):
    from onepass import _tokenizer_assets

    from onepass.llm import wordtable

    c = ChunkTokens(_tokenizer_assets.path("word_bpe_49k.json"))
    ids = lambda x: np.array(c.tokenizer.encode(x, add_special_tokens=False).ids, "<u4").tobytes()
    rng = random.Random(5)
    simple = [*map(chr, range(1, 128)), *"aAbst  ''..12", *["'s", "'t", "'re", "'ve", "'LL", "'m", "'d"] * 3]
    strange = [*map(chr, range(0x80, 0x180)), *"\0\u0301\u2003İΣς字", "<|endoftext|>", "x" * 17, "é" * 8, "é" * 9]
    for window, words in ((1 << 20, 500_000), (7, 500_000), (40, 3)):
        monkeypatch.setattr(wordtable, "WINDOW", window)
        monkeypatch.setattr(wordtable, "TABLE_WORDS", words)
        for k in range(500):
            kinds = simple if k % 2 else simple + strange
            texts = ["".join(rng.choice(kinds) for _ in range(rng.randrange(40))) for _ in range(rng.randrange(5))]
            assert c.encode(texts) == [ids(x) for x in texts]
    many = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 9))) for _ in range(30_000)]
    assert c.encode([" ".join(many)])[0] == ids(" ".join(many))
    assert 2 * c.table.words <= len(c.table.keys)


def test_other_tokenizers_are_used_by_chunks(tmp_path):
    import json

    from onepass import _tokenizer_assets

    rules = json.load(open(_tokenizer_assets.path("word_bpe_49k.json")))
    rules["normalizer"]["normalizers"].pop()  # upper case stays
    (tmp_path / "other.json").write_text(json.dumps(rules))
    c = ChunkTokens(str(tmp_path / "other.json"))
    x = "The THE the, don't Über."
    assert c.table is None and c.encode([x])[0] == np.array(c.tokenizer.encode(x, add_special_tokens=False).ids, "<u4").tobytes()


def test_planted_benchmark_passages(spark):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(6))
    items = [(i, " ".join(word() for _ in range(rng.randint(6, 50)))) for i in range(30)]
    docs, want = [], set()
    for d in range(200):
        words = [word() for _ in range(120)]
        if d % 4 == 0:
            i = rng.randrange(30)
            passage = items[i][1].upper().split()
            if len(passage) >= 20 and d % 8 == 0:
                for k in range(3, len(passage), 9):  # substitutions
                    passage[k] = word()
            words[40:40] = passage
            want.add((d, i))
        docs.append((d, " ".join(words)))
    got = contaminated_spans(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want
    assert all(r.start == 40 for r in got if r.doc_id % 8)


def test_clean_documents_leave_no_stretches(spark):
    """Few positions pass the scan by accident, as each of them is shuffled and joined."""
    from onepass.llm.common import Scratch

    tables = []

    class Watched(Scratch):
        def table(self, df):
            tables.append(super().table(df))
            return tables[-1]

    rng = random.Random(6)
    words = lambda n: " ".join(str(rng.getrandbits(40)) for _ in range(n))
    docs = [(d, words(1000)) for d in range(200)]
    items = [(i, words(40)) for i in range(500)]
    docs[7] = (7, docs[7][1] + " " + items[3][1])
    got = contaminated_spans(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string"), scratch=Watched(spark)).collect()
    assert [(r.doc_id, r.item_id, r.start, r.n_words) for r in got] == [(7, 3, 1000, 40)]
    assert tables[1].count() < 400  # of 800,000 seeds


def test_a_passage_does_not_go_on_in_the_next_document(spark):
    """Texts are hashed together, but no seed spans two of them, whatever the benchmark's lengths; nor do empty ones shift places."""
    passage = [f"p{i}" for i in range(26)]
    texts = ["", "a b", " ".join(passage[:9]), " ".join(passage[9:18]), None, " ".join(["x", *passage, "y"]), "", " ".join(passage[:5]), " ".join(passage[4:6]), "z " + " ".join(passage[2:8])]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").coalesce(1)
    items = spark.createDataFrame([(1, " ".join(passage)), (2, " ".join(passage[2:8])), (3, "p25")], "item_id long, text string")
    got = {(r.doc_id, r.item_id, r.start, r.n_words, r.n_agree) for r in contaminated_spans(docs, items).collect()}
    assert got == {(2, 2, 2, 6, 6), (5, 1, 1, 26, 26), (5, 2, 3, 6, 6), (5, 3, 26, 1, 1), (9, 2, 1, 6, 6)}


def test_no_substitution_hides_a_span():
    """Every way to change two words of 13 leaves one mask whole, at some place; so do the blocks of shorter items."""
    from itertools import combinations

    from onepass.llm.decontam import block_seeds, mask_offsets

    for changed in combinations(range(13), 2):
        assert any(not set(changed) & set((o + i).tolist()) for o in mask_offsets() for i in range(13 - int(o[-1])))
    for n in range(1, 13):
        words = np.arange(n, dtype=np.uint64) + np.uint64(50)
        blocks = [set(range(at, at - size)) for size, at, _ in block_seeds(words, 0.8)]
        assert set().union(*blocks) == set(range(n))
        for changed in combinations(range(n), n - int(np.ceil(0.8 * n - 1e-9))):
            assert any(not set(changed) & b for b in blocks)


def test_decontamination_equals_an_alignment_search(spark, sf):
    """Every document against every item at every diagonal."""
    docs = [(r.doc_id, (r.text or "").lower().split()) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rng = random.Random(11)
    items = [(r.item_id, r.text.lower().split()) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    for k, n in enumerate((2, 4, 5, 6, 8, 9, 10, 11, 12)):  # short items, of which a document has a changed copy
        words = [f"s{k}w{i}" for i in range(n)]
        items.append((1000 + k, words))
        changed = list(words)
        for i in rng.sample(range(n), n - int(np.ceil(0.8 * n))):
            changed[i] = "other"
        docs.append((10_000 + k, ["before", *changed, "after"]))
    numbers = defaultdict(lambda: len(numbers))
    code = lambda words: np.array([numbers[w] for w in words], np.int64)
    coded, want = [(i, code(w)) for i, w in items], set()
    for d, words in docs:
        x = code(words)
        for i, y in coded:
            need = min(13, len(y))
            if len(x) < need:
                continue
            room = np.concatenate([np.full(len(y), -1), x, np.full(len(y), -1)])
            for shift in np.flatnonzero(np.convolve(np.isin(room, y), np.ones(len(y)), "valid") >= 0.8 * need):
                same = np.concatenate([[0], np.cumsum(room[shift : shift + len(y)] == y)])
                lo, hi = max(0, len(y) - int(shift)), min(len(y), len(y) + len(x) - int(shift))
                same = same[lo : hi + 1]
                if len(same) > need and (same[need:] - same[:-need] >= np.ceil(0.8 * need - 1e-9)).any():
                    want.add((d, i))
                    break
    got = contaminated_spans(spark.createDataFrame([(d, " ".join(w)) for d, w in docs], "doc_id long, text string"), spark.createDataFrame([(i, " ".join(w)) for i, w in items], "item_id long, text string"))
    assert {(r.doc_id, r.item_id) for r in got.collect()} == want and len(want) > 9


def test_embeddings_equal_brute_force(spark):
    rng = np.random.default_rng(1)
    base = rng.standard_normal((300, 16))
    x = np.concatenate([base, base[:150] + 0.12 * rng.standard_normal((150, 16)), base[:20], base[:20] * 3]).astype(np.float32)
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<float>")
    u = x.astype(float) / np.linalg.norm(x.astype(float), axis=1, keepdims=True)
    close = u @ u.T >= 0.9
    want = roots(len(x), np.argwhere(np.triu(close, 1)).tolist())
    for block in (4096, 40):
        got = embedding_duplicates(df, cell_rows=60, block=block).orderBy("vec_id").toPandas()
        found = got.n_links.sum() / (close.sum() - len(x))
        assert 0.9 <= found <= 1 and (got.n_links <= close.sum(axis=1) - 1).all()
        if found == 1:
            assert got.component_id.tolist() == want


def test_toxicity_held_out(spark, sf):
    sf = sf.replace("sf0.001", "sf0.1")
    got = queries()["op3_toxicity"](spark, sf).toPandas()
    assert (got.held_out == [zlib.crc32(str(i).encode()) % 5 == 0 for i in got.doc_id]).all()
    labels = spark.read.parquet(f"{sf}/labels.parquet").toPandas()
    m = got.merge(labels, on="doc_id")
    m = m[m.held_out]
    assert (m.predicted == m.toxic).mean() > 0.97 and m[m.toxic == 1].predicted.mean() > 0.8
    assert got.predicted.tolist() == (got.score >= 0.5).astype(int).tolist()


def test_quality_agrees_with_labels(spark, sf):
    sf = sf.replace("sf0.001", "sf0.01")
    got = queries()["op10_quality_classifier"](spark, sf).toPandas().merge(spark.read.parquet(f"{sf}/labels.parquet").toPandas(), on="doc_id")
    assert (got.kept == (got.quality == 1)).mean() > 0.97


def test_quality_held_out(spark, sf):
    """Rows that no label of which was seen: a fifth of the labels, by a hash of the id."""
    from pyspark.sql import functions as F

    from onepass.llm.quality import fit_quality, quality_features, score_features

    sf = sf.replace("sf0.001", "sf0.1")
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    fold = F.pmod(F.xxhash64("doc_id", F.lit("held")), F.lit(5))
    features = Scratch(spark).table(quality_features(docs))
    model = fit_quality(docs, labels.where(fold != 0), features=features)
    got = score_features(features, model).join(labels.where(fold == 0), "doc_id").toPandas()
    right = ((got.score >= 0.5) == (got.quality == 1)).mean()
    print(f"held out: {len(got)} rows, agreement {right:.4f}")
    assert len(got) > 500 and right > 0.97


def test_the_surest_rows_of_all(spark, monkeypatch):
    """Those taken are the surest of every unlabelled row, whatever the tasks."""
    from pyspark.sql import functions as F

    from onepass.llm import quality as q

    rng = np.random.default_rng(2)
    stats = rng.random((500, q._STATS))
    edges = np.tile(np.arange(1, q.BINS + 1) / (q.BINS + 1), (q._STATS, 1))
    a, b = q.View(q._STATS * (q.BINS + 1), 1.0), q.View(q.META_BUCKETS, 3.0)
    a.w = rng.standard_normal(len(a.w)) * 2
    df = spark.createDataFrame([(i, r.tolist(), "s", "en", 10) for i, r in enumerate(stats)], q.FEATURES).repartition(70).withColumn("order", F.col("doc_id"))
    got = {(t, y): [r[3] for r in rows] for t in "ab" for y in (0, 1) for rows in [[r for r in q.surest(df, {"a": a, "b": b}, edges, {1: 7, 0: 5}) if r[:2] == (t, y)]]}
    margin = a.w[q.binned(stats, edges)].sum(axis=1)
    assert got["a", 1] == np.argsort(-margin, kind="stable")[:7].tolist() and got["a", 0] == np.argsort(margin, kind="stable")[:5].tolist()
    assert not got["b", 1] and not got["b", 0]  # a view that knows nothing is sure of nothing


def test_url_query(spark, sf):
    rules = {"com/en/": "block", "example.com/en/7": "allow", "net/de/": "allow", "example.net/de/8": "block", "org/es/": "block"}
    pages = {r.page_id: r.url for r in spark.read.parquet(f"{sf}/pages.parquet").collect()}
    for r in queries()["op5_url_filters"](spark, sf).collect():
        host, path = "", ""
        if pages[r.page_id] and "://" in pages[r.page_id]:
            rest = re.split(r"[?#]", pages[r.page_id].split("://", 1)[1])[0]
            host, _, path = rest.partition("/")
            host, path = host.lower(), "/" + path if "/" in rest else ""
        fits = [k for k in rules if (host == k.split("/")[0] or host.endswith("." + k.split("/")[0])) and path.startswith("/" + k.partition("/")[2])]
        best = max(fits, key=len, default=None)
        assert (r.host, r.path, r.rule) == (host, path, best)
        assert best is None or r.verdict == rules[best]


def test_mined_rules_equal_all_subsets(spark):
    """Every rule and every mined verdict against an enumeration of all token sets, on planted labels."""
    from itertools import combinations

    rng = random.Random(9)
    rows = []
    for i in range(600):
        host = f"{rng.choice(['win', 'news', 'shop'])}.{rng.choice(['alpha', 'beta'])}.org"
        path = "/".join(rng.choice(["deal", "post", "tag", "en"]) for _ in range(rng.randint(0, 3)))
        rows.append((i, f"https://{host}/{path}", int(rng.random() < (0.9 if "win" in host and "deal" in path else 0.3 if "shop" in host else 0.05))))
    pages = spark.createDataFrame([r[:2] for r in rows], "page_id long, url string")
    bad = spark.createDataFrame([(r[0], r[2]) for r in rows if r[0] % 2], "page_id long, bad int")

    def tokens(url):
        host, _, path = url.split("://")[1].partition("/")
        parts = [x for x in path.split("/") if x]
        return {f"label={x}" for x in host.split(".")} | {f"seg={x}" for x in parts} | ({f"depth={len(parts)}"} if parts else set())

    n_all, n_bad = Counter(), Counter()
    for i, url, y in rows:
        if i % 2:
            for k in range(1, len(tokens(url)) + 1):
                for c in combinations(sorted(tokens(url)), k):
                    n_all[c] += 1
                    n_bad[c] += y
    sets = {c: n_bad[c] / n_all[c] for c in n_all if n_bad[c] >= 10}
    want = {c for c, x in sets.items() if x >= 0.8 and not any(s in sets and sets[s] >= x for k in range(1, len(c)) for s in combinations(c, k))}
    mined = mine_rules(label_urls(pages, bad), min_count=10)
    assert {tuple(r.antecedent) for r in mined.collect()} == want and len(want) >= 2
    got = {r.page_id: r for r in judge_urls(pages, mined, rules=[("beta.org/en/", "allow")]).collect()}
    for i, url, _ in rows:
        fits = [c for c in want if set(c) <= tokens(url)]
        ruled = ".beta.org/en/" in url
        assert (got[i].rule is not None) == ruled and got[i].verdict == ("block" if fits and not ruled else "allow")
        if fits and not ruled:
            assert tuple(got[i].mined_rule) == min(fits, key=lambda c: (-sets[c], -n_bad[c], c))


def test_pipeline(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    scratch = Scratch(spark)
    before = docs
    for name, stage in p.STAGES[:-1]:
        after = scratch.table(stage(spark, before, sf))
        assert after.columns == p.COLUMNS and after.count() <= before.count()
        before = after
    pieces = p.STAGES[-1][1](spark, before, sf).toPandas()
    assert set(pieces.doc_id) == {r.doc_id for r in before.collect()}
    assert same(p.run(spark, sf).toPandas(), pieces)
    hit = contaminated_spans(before, spark.read.parquet(f"{sf}/benchmark.parquet"))
    assert hit.count() == 0


def test_embeddings_in_rounds_of_cells(spark):
    """However few copies a round may deal out, all cells get their turn and no link is lost."""
    from onepass.llm import embeddings as E

    assert E.rounds([(0, 5), (2, 5), (3, 20), (7, 1), (8, 1)], 10) == [(0, 3), (3, 7), (7, 9)] and E.rounds([], 10) == []
    rng = np.random.default_rng(2)
    base = rng.standard_normal((200, 8))
    x = np.concatenate([base, base[:90] + 0.15 * rng.standard_normal((90, 8)), base[:5] * 2])
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<double>")
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    close = u @ u.T >= 0.9
    got = E.embedding_duplicates(df, cell_rows=20, block=50, round_copies=700).orderBy("vec_id").toPandas()
    assert got.n_links.tolist() == (close.sum(axis=1) - 1).tolist()
    assert got.component_id.tolist() == roots(len(x), np.argwhere(np.triu(close, 1)).tolist())
