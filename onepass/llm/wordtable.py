"""Token ids of many texts at once, for a tokenizer whose words are known: a table of words looked up with NumPy.

The table holds what the tokenizer itself said of each word, and is used only with a tokenizer whose normalizer and
pre-tokenizer are those of `RULES`. A chunk (what stands between white space) goes to the tokenizer as it is where it has
a character that is neither ASCII nor a letter from U+00C0 to U+00FF, a NUL, one of the tokenizer's added tokens or a word
longer than `WORD_BYTES`.
"""

from __future__ import annotations

import json
from collections.abc import Callable

import numpy as np

from onepass.llm.common import mix

TABLE_WORDS = 500_000  # words that a table holds before it forgets them all; bounds memory, not results
TOKEN_BATCH = 200  # words or chunks that the tokenizer takes at a time: what it returns for each is far larger than the ids
WORD_BYTES = 16
WINDOW = 1 << 20  # bytes of text that are looked up at a time

RULES = (
    {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]},
    {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
)

SPACE, LETTER, DIGIT, MARK, ODD = range(5)
_LOWER = np.array([c + 32 if 65 <= c <= 90 else c for c in range(256)], np.uint8)
_KIND = np.full(256, ODD, np.uint8)
_KIND[1:128] = [SPACE if c in b" \t\n\v\f\r" else LETTER if chr(c).isalpha() else DIGIT if chr(c).isdigit() else MARK for c in range(1, 128)]
_SHOWN = {c: c if 32 < c < 127 or 160 < c < 256 and c != 173 else None for c in range(256)}  # the character that stands for a byte
_SHOWN |= {c: 256 + i for i, c in enumerate(c for c in _SHOWN if _SHOWN[c] is None)} | {32: 32}  # a space parts words here
_FIRST = np.array([(1 << 8 * n) - 1 for n in range(9)], np.uint64)  # masks of the first n bytes


def fits(tokenizer) -> bool:
    """Whether `tokenizer` makes words as `RULES` say, and its added tokens are plain marks inside a chunk."""
    if tokenizer.normalizer is None or tokenizer.pre_tokenizer is None:
        return False
    rules = tuple(json.loads(part.__getstate__()) for part in (tokenizer.normalizer, tokenizer.pre_tokenizer))
    added = tokenizer.get_added_tokens_decoder().values()
    return rules == RULES and not any(t.normalized or t.lstrip or t.rstrip or t.single_word or not t.content or t.content.split() != [t.content] for t in added)


class WordTable:
    """Words as two integers each, in open addressing with linear probing; at most half of the slots are taken."""

    def __init__(self, tokenizer, closes: np.ndarray, chunks: Callable[[list[str]], list[bytes]]):
        from tokenizers import Tokenizer, pre_tokenizers

        self.closes, self.chunks = closes, chunks
        self.model = Tokenizer(tokenizer.model)  # the same merges, without the rules that words have passed already
        self.model.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        self.added = [t.content.encode() for t in tokenizer.get_added_tokens_decoder().values()]
        self.forget()

    def forget(self) -> None:
        self.words, self.used, self.ids = 0, 0, np.empty(1 << 14, "<u4")
        self.slots(1 << 13)

    def slots(self, n: int) -> None:
        self.keys, self.spans = np.zeros((n, 2), np.uint64), np.zeros(n, np.int64)
        self.shift = np.uint64(65 - n.bit_length())

    def home(self, keys: np.ndarray) -> np.ndarray:
        return (mix(keys[:, 0] ^ mix(keys[:, 1])) >> self.shift).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The slot of each key, -1 where the table does not have it."""
        out = self.home(keys)
        todo = np.arange(len(keys))
        while len(todo):
            have, want = self.keys.take(out[todo], axis=0), keys[todo] if len(todo) < len(keys) else keys
            other = (have[:, 0] != want[:, 0]) | (have[:, 1] != want[:, 1])
            empty = have[:, 0] == 0
            out[todo[empty]] = -1
            todo = todo[other & ~empty]
            out[todo] = (out[todo] + 1) % len(self.keys)
        return out

    def insert(self, keys: np.ndarray, spans: np.ndarray) -> None:
        """Keys that differ from each other and from all that the table has."""
        if 2 * (self.words + len(keys)) > len(self.keys):
            old, had = self.keys[:, 0] != 0, (self.keys, self.spans)
            self.slots(1 << (2 * (self.words + len(keys))).bit_length())
            self.words = 0
            self.insert(had[0][old], had[1][old])
        self.words += len(keys)
        slot, todo = self.home(keys), np.arange(len(keys))
        while len(todo):
            free = todo[self.keys[slot[todo], 0] == 0]
            at, first = np.unique(slot[free], return_index=True)
            self.keys[at], self.spans[at] = keys[free[first]], spans[free[first]]
            left = np.ones(len(keys), bool)
            left[free[first]] = False
            todo = todo[left[todo]]
            slot[todo] = (slot[todo] + 1) % len(self.keys)

    def put(self, ids: np.ndarray, at: int) -> None:
        """Writes ids behind those that are used; they are kept only once `used` covers them."""
        if at + len(ids) > len(self.ids):
            grown = np.empty(max(2 * len(self.ids), at + len(ids)), "<u4")
            grown[:at] = self.ids[:at]
            self.ids = grown
        self.ids[at : at + len(ids)] = ids

    def learn(self, keys: np.ndarray, words: list[bytes]) -> None:
        encode, spans = self.model.encode_batch_fast, []
        for at in range(0, len(words), TOKEN_BATCH):
            part = b" ".join(words[at : at + TOKEN_BATCH]).decode("latin-1").translate(_SHOWN)
            ids = np.array(encode([part], add_special_tokens=False)[0].ids, "<u4")
            ends = np.flatnonzero(self.closes[ids]) + 1
            if len(ends) != len(words[at : at + TOKEN_BATCH]) or len(ids) != ends[-1]:  # a word without an end-of-word mark: each by itself
                each = [e.ids for e in encode(part.split(" "), add_special_tokens=False)]
                ids, ends = np.array(sum(each, []), "<u4"), np.cumsum([len(e) for e in each])
            counts = np.diff(ends, prepend=0)
            self.put(ids, self.used)
            spans.append((self.used + ends - counts) << 8 | counts)
            self.used += len(ids)
        self.insert(keys, np.concatenate(spans))

    def encode(self, texts: list[bytes]) -> list[bytes]:
        """The ids of each text as little-endian bytes."""
        if not texts:
            return []
        if self.words > TABLE_WORDS:
            self.forget()
        joined = b" " + b"\n".join(texts) + b"\n" + b" " * (WORD_BYTES + 8)
        ends = np.cumsum([1 + len(t) for t in texts]) + 1
        raw = np.frombuffer(joined, np.uint8)
        low, kind = _LOWER[raw], _KIND[raw]
        pair = np.flatnonzero(raw == 0xC3)  # first byte of U+00C0 to U+00FF, of which two are signs and not letters
        pair = pair[(raw[pair + 1] != 0x97) & (raw[pair + 1] != 0xB7)]
        kind[pair] = kind[pair + 1] = LETTER
        low[pair[raw[pair + 1] < 0x9F] + 1] |= 0x20
        for content in self.added:
            at = joined.find(content)
            while at >= 0:
                kind[at] = ODD
                at = joined.find(content, at + 1)
        gaps = np.flatnonzero(kind == SPACE)  # windows end behind one
        a, n, total, parts = 1, int(ends[-1]), 0, []
        cuts = np.zeros(len(texts) + 1, np.int64)
        while a < n:
            gap = int(np.searchsorted(gaps, a + WINDOW))
            b = min(n, 1 + int(gaps[gap - 1] if gaps[gap - 1] >= a else gaps[gap]))
            starts, ids, counts = self.window(joined, low, kind, a, b)
            upto = np.concatenate([[0], np.cumsum(counts)])
            first, last = np.searchsorted(ends, [a, b], "right")
            cuts[first + 1 : last + 1] = total + upto[np.searchsorted(starts, ends[first:last])]
            total += len(ids)
            parts.append(ids)
            a = b
        out = np.concatenate(parts).tobytes() if parts else b""
        cuts *= 4
        return [out[i:j] for i, j in zip(cuts[:-1].tolist(), cuts[1:].tolist())]

    def window(self, joined: bytes, low: np.ndarray, kind: np.ndarray, a: int, b: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Start of each word or chunk from `a` to `b`, all their ids, and how many each has; white space is before both."""
        here, before = kind[a:b], kind[a - 1 : b - 1]
        bound = (here != before) | (here == DIGIT)
        marks = np.flatnonzero(low[a:b] == 39)
        if len(marks := marks[bound[marks]]):  # an apostrophe that begins a run of marks takes s, t, m, d, re, ve or ll along
            one, two = low[a + marks + 1], low[np.minimum(a + marks + 2, len(low) - 1)]
            for size, which in ((1, np.isin(one, list(b"stmd"))), (2, np.isin(one, list(b"rv")) & (two == 101) | (one == 108) & (two == 108))):
                bound[marks[which] + 1] = False
                bound[marks[which] + 1 + size] = True
        at = np.flatnonzero(bound)
        word = here[at] != SPACE
        sizes = np.diff(at, append=b - a)[word]
        starts = at[word]
        odd = np.concatenate([np.flatnonzero(here == ODD), starts[sizes > WORD_BYTES]])
        lead, left = None, []
        if len(odd):
            opens = (here != SPACE) & (before == SPACE)
            first, last = np.flatnonzero(opens), np.flatnonzero((here == SPACE) & (before != SPACE))
            number = np.cumsum(opens) - 1
            whole = np.zeros(len(first), bool)
            whole[number[odd]] = True
            lead = whole[number[starts]]
            keep = ~lead | opens[starts]
            starts, sizes, lead = starts[keep], sizes[keep], lead[keep]
            left = [joined[i:j].decode() for i, j in zip((a + first[whole]).tolist(), (a + last[whole]).tolist())]
        starts += a
        words = starts if lead is None else starts[~lead]
        lengths = sizes if lead is None else sizes[~lead]
        spans = self.spans_of(low, words, lengths)
        where, counts = spans >> 8, spans & 255
        if lead is not None:
            ids = self.chunks(left)
            sizes = np.array([len(x) // 4 for x in ids], np.int64)
            self.put(np.frombuffer(b"".join(ids), "<u4"), self.used)
            order = np.argsort(np.concatenate([np.flatnonzero(~lead), np.flatnonzero(lead)]))
            where = np.concatenate([where, self.used + np.cumsum(sizes) - sizes])[order]
            counts = np.concatenate([counts, sizes])[order]
        where -= np.cumsum(counts) - counts
        return starts, self.ids[np.repeat(where, counts) + np.arange(int(counts.sum()))], counts

    def spans_of(self, low: np.ndarray, starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Where in `ids` those of each word begin, and in the last eight bits how many they are."""
        eight = np.ndarray(len(low) - 7, "<u8", low, strides=(1,))
        keys = np.empty((len(starts), 2), np.uint64)
        keys[:, 0] = eight[starts] & _FIRST[np.minimum(sizes, 8)]
        keys[:, 1] = eight[starts + 8] & _FIRST[np.maximum(sizes, 8) - 8]
        slot = self.find(keys)
        if len(new := np.flatnonzero(slot < 0)):
            new = new[np.lexsort((keys[new, 1], keys[new, 0]))]
            some = keys[new]
            new = new[np.concatenate([[True], (some[1:] != some[:-1]).any(axis=1)])]
            text = low.data
            self.learn(keys[new], [bytes(text[i:j]) for i, j in zip(starts[new].tolist(), (starts[new] + sizes[new]).tolist())])
            slot = self.find(keys)
        return self.spans[slot]
