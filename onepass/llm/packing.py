"""Packing of tokenised documents into fixed-length training sequences: first-fit decreasing over a tournament tree.

Every document becomes its token ids and one closing id. It is cut at multiples of the sequence length; whole-length
pieces are sequences of their own and the rest of each document is packed by first-fit decreasing, independently in
randomised groups of about `GROUP_DOCS` documents, so a group's size does not follow any column's values.
Null texts count as empty (their one piece is the closing id alone). Repeated rows are packed as rows of their own.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from onepass.llm.common import Scratch, slices, worker_cache
from onepass.llm.wordtable import TOKEN_BATCH, WordTable, fits

SEQUENCE = 2048
END_ID = 1
GROUP_DOCS = 4096
TOKEN_CACHE = 250_000  # chunks in each of the two generations that a worker remembers; bounds memory, not results
TOKEN_LONG = 64  # characters; longer chunks are not remembered
TOKENIZER = "word_bpe_49k.json"


class ChunkTokens:
    """White-space separated chunk -> its ids as little-endian bytes, for a tokenizer that never joins across white space.

    Chunks that are all letters, or letters and one closing mark, are encoded many at a time: such a chunk is exactly
    one word to the tokenizer, and a word's last token is known by its end-of-word mark. Chunks are remembered in two
    generations: once the young one is full it becomes the old one, of which what is met again is young again.
    Where a table of words fits the tokenizer, only the chunks that it leaves come this way.
    """

    def __init__(self, path: str):
        import re

        from tokenizers import Tokenizer

        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.tokenizer = Tokenizer.from_file(path)
        vocab = self.tokenizer.get_vocab()
        self.closes = np.zeros(max(vocab.values()) + 1, bool)
        for token, i in vocab.items():
            self.closes[i] = token.endswith("</w>")
        self.split = re.compile(r"[^ \n\t\r]+").findall
        self.table = WordTable(self.tokenizer, self.closes, self.encode_chunks) if fits(self.tokenizer) else None

    def unknown(self, chunks: set[str]) -> set[str]:
        """Those of `chunks` that neither generation has; all others are young afterwards."""
        young, old = self.young, self.old
        new = chunks.difference(young)
        back = [c for c in new if c in old]
        for c in back:
            young[c] = old[c]
        new.difference_update(back)
        return new

    def learn(self, chunks: set[str]) -> None:
        young, encode = self.young, self.tokenizer.encode_batch_fast
        words, marked, rest = set(), [], []
        for c in chunks:
            if c.isalpha() and c.lower().isalpha():
                words.add(c)
            elif c[-1] in ".,!?;:" and (w := c[:-1]).isalpha() and w.lower().isalpha():
                marked.append(c)
            else:
                rest.append(c)
        words |= self.unknown({c[:-1] for c in marked})
        rest += self.unknown({c[-1] for c in marked}).difference(rest)
        order = list(words)
        for at in range(0, len(order), TOKEN_BATCH):
            part = order[at : at + TOKEN_BATCH]
            ids = np.array(encode([" ".join(part)], add_special_tokens=False)[0].ids, "<u4")
            ends = np.flatnonzero(self.closes[ids]) + 1
            if len(ends) != len(part):
                rest += part
                continue
            raw, a = ids.tobytes(), 0
            for word, b in zip(part, (4 * ends).tolist()):
                young[word] = raw[a:b]
                a = b
        for at in range(0, len(rest), TOKEN_BATCH):
            part = rest[at : at + TOKEN_BATCH]
            for c, e in zip(part, encode(part, add_special_tokens=False)):
                young[c] = np.array(e.ids, "<u4").tobytes()
        for c in marked:
            young[c] = young[c[:-1]] + young[c[-1]]

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text."""
        return self.table.encode([text.encode() for text in texts]) if self.table else self.encode_chunks(texts)

    def encode_chunks(self, texts: list[str]) -> list[bytes]:
        """The ids of each text. The texts of a call share one look for unknown chunks, so keep their number small."""
        split = [self.split(text) for text in texts]
        if len(self.young) > TOKEN_CACHE:
            self.young, self.old = {}, self.young
        chunks = set().union(*split)
        self.learn(self.unknown(chunks))
        get = self.young.__getitem__
        out = [b"".join(map(get, each)) for each in split]
        for c in chunks:
            if len(c) > TOKEN_LONG:
                self.young.pop(c, None)
                self.young.pop(c[:-1], None)
        return out


def tokenize(docs: DataFrame, id_col: str, text_col: str, tokenizer: str | None = None, sequence: int = SEQUENCE, keep_ids: bool = False) -> DataFrame:
    """doc_id, doc_tokens and, per piece, ids_crc32 (and ids, when asked for): one row per document."""
    schema = "doc_id long, doc_tokens long, crcs array<long>" + (", ids array<int>" if keep_ids else "")

    def run(batches):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        path = tokenizer
        if path is None:
            from onepass import _tokenizer_assets

            path = _tokenizer_assets.path(TOKENIZER)
        chunks = worker_cache(("tokens", path), lambda: ChunkTokens(path))
        end = np.array([END_ID], "<u4").tobytes()
        for batch in batches:
            for part in slices(batch):
                crcs, counts, kept = [], [], []
                for raw in chunks.encode([text or "" for text in part.column(1).to_pylist()]):
                    raw += end
                    counts.append(len(raw) // 4)
                    crcs.append([zlib.crc32(raw[a : a + 4 * sequence]) for a in range(0, len(raw), 4 * sequence)])
                    if keep_ids:
                        kept.append(np.frombuffer(raw, "<i4"))
                columns = [part.column(0), pa.array(counts, pa.int64()), pa.array(crcs, pa.list_(pa.int64()))]
                names = ["doc_id", "doc_tokens", "crcs"]
                if keep_ids:
                    columns.append(pa.array(kept, pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(columns, names)

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].cast("string").alias("text")).mapInArrow(run, schema)


class Tournament:
    """Free room of bins as leaves; every inner node holds the larger of its two, so the first bin with room is found by descent."""

    def __init__(self, bins: int, room: int):
        self.base = 1
        while self.base < max(1, bins):
            self.base *= 2
        self.tree = [room] * (2 * self.base)

    def take(self, size: int) -> tuple[int, int]:
        """(bin, room it had) of the leftmost bin with room for `size`, which it loses."""
        tree, at = self.tree, 1
        while at < self.base:
            at *= 2
            if tree[at] < size:
                at += 1
        had = tree[at]
        tree[at] = had - size
        leaf = at - self.base
        while at > 1:
            at //= 2
            tree[at] = max(tree[2 * at], tree[2 * at + 1])
        return leaf, had


def first_fit_decreasing(sizes: list[int], room: int) -> list[tuple[int, int]]:
    """(bin, offset) of each item, the largest first; ties keep their order."""
    out: list[tuple[int, int]] = [(0, 0)] * len(sizes)
    tree = Tournament(len(sizes), room)
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        leaf, had = tree.take(sizes[i])
        out[i] = (leaf, room - had)
    return out


def pack_lengths(tokenized: DataFrame, sequence: int = SEQUENCE, group_docs: int = GROUP_DOCS, seed: int = 17) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, padded_to.

    `padded_to` is the length that the sequence is stored at: its own where that is a power of two, else `sequence`.
    """
    import pandas as pd

    groups = max(1, -(-tokenized.count() // group_docs))
    keyed = tokenized.select("doc_id", "doc_tokens", "crcs", F.pmod(F.xxhash64("doc_id", "doc_tokens", F.element_at("crcs", 1), F.lit(seed)), F.lit(groups)).alias("pack_group"))

    def pack(key, pdf):
        pdf = pdf.sort_values(["doc_id", "doc_tokens"], kind="stable")
        ids, counts, crcs = pdf["doc_id"].tolist(), pdf["doc_tokens"].tolist(), pdf["crcs"].tolist()
        rests = [c % sequence for c in counts]
        having = [i for i, r in enumerate(rests) if r]
        placed = first_fit_decreasing([rests[i] for i in having], sequence)
        fill: dict[int, int] = {}
        for i, (leaf, offset) in zip(having, placed):
            fill[leaf] = max(fill.get(leaf, 0), offset + rests[i])
        where, free, rows = dict(zip(having, placed)), len(having), []
        for i, (doc, count) in enumerate(zip(ids, counts)):
            for k, start in enumerate(range(0, count, sequence)):
                length = min(sequence, count - start)
                if length == sequence:
                    leaf, offset, total = free, 0, sequence
                    free += 1
                else:
                    leaf, offset = where[i]
                    total = fill[leaf]
                rows.append((doc, start, length, int(crcs[i][k]), count, (int(key[0]) << 32) + leaf, offset, total if total & (total - 1) == 0 else sequence))
        return pd.DataFrame(rows, columns=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "padded_to"])

    kinds = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, padded_to long"
    return keyed.groupBy("pack_group").applyInPandas(pack, kinds)


def pack_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, sequence: int = SEQUENCE, group_docs: int = GROUP_DOCS, seed: int = 17) -> DataFrame:
    """Pieces of all documents, see `pack_lengths`. The ids themselves: `tokenize(..., keep_ids=True)`, cut by start and length."""
    scratch = Scratch(docs.sparkSession)
    return pack_lengths(scratch.table(tokenize(docs, id_col, text_col, tokenizer, sequence)), sequence, group_docs, seed)


def op2_packing(spark, sf_dir: str) -> DataFrame:
    """All of `documents` in sequences of at most 2048 tokens."""
    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
