"""Byte-pair encoding over ragged numpy arrays.

Texts are cut into pre-tokens by character class for a whole batch at once, equal pre-tokens are
found by a 64-bit rolling hash, and the distinct ones are encoded together: in every round each
sequence merges all places of its own lowest-rank pair. A merge's product is made by one rule only, so
pairs that a merge creates never outrank the merged one and the rounds reach the greedy result.
"""

from __future__ import annotations

import json
import re

import numpy as np

LETTER, NUMBER, OTHER, SPACE = 1, 2, 3, 0
CONTRACTIONS = re.compile("'(?:s|t|re|ve|m|ll|d)")
NONE = np.iinfo(np.int64).max


def byte_chars() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies: printable bytes themselves, the rest from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    hidden = [b for b in range(256) if b not in shown]
    return [chr(b) if b in shown else chr(256 + hidden.index(b)) for b in range(256)]


class Characters:
    """Class and hash value of every code point, and powers for rolling hashes."""

    def __init__(self, most: int = 1 << 21):
        import regex

        every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
        self.kind = np.full(0x110000, OTHER, np.uint8)
        for kind, pattern in ((LETTER, r"\p{L}+"), (NUMBER, r"\p{N}+"), (SPACE, r"\p{White_Space}+")):
            for m in regex.finditer(pattern, every):
                a, b = (ord(m[0][0]), ord(m[0][-1]))
                self.kind[a : b + 1] = kind
        draw = np.random.default_rng(20)
        self.value = draw.integers(1, 1 << 63, 0x110000, dtype=np.uint64)
        self.grow(most)

    def grow(self, most: int) -> None:
        r = np.uint64(0x9E3779B97F4A7C15 | 1)
        inverse = np.uint64(pow(int(r), -1, 1 << 64))
        self.power, self.inverse = (np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(most, x, np.uint64))]) for x in (r, inverse))

    def sums(self, codes: np.ndarray) -> np.ndarray:
        if len(codes) >= len(self.power):
            self.grow(2 * len(codes))
        out = np.zeros(len(codes) + 1, np.uint64)
        np.cumsum(self.value[codes] * self.power[: len(codes)], out=out[1:])
        return out

    def hashes(self, sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        h = (sums[end] - sums[start]) * self.inverse[start]
        h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        return h ^ (h >> np.uint64(32)) ^ ((end - start).astype(np.uint64) << np.uint64(48))


def codes_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Code points of all texts in a row, and where each text starts (one more entry for the end)."""
    codes = np.frombuffer("".join(texts).encode("utf-32-le"), np.uint32)
    return codes, np.cumsum([0, *map(len, texts)])


def runs(kind: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Starts of runs of one class that don't cross texts, and the end."""
    new = np.ones(len(kind) + 1, bool)
    np.not_equal(kind[1:], kind[:-1], out=new[1:-1])
    new[bounds] = True
    return np.flatnonzero(new)


def leading_space_tokens(codes: np.ndarray, bounds: np.ndarray, chars: Characters) -> tuple[np.ndarray, np.ndarray]:
    """Runs of letters, numbers or others with one blank before them; other white space apart, without what a run's last blank joins."""
    kind = chars.kind[codes]
    at = runs(kind, bounds)
    a, b = at[:-1], at[1:]
    space = kind[a] == SPACE
    last = np.zeros(len(codes) + 1, bool)
    last[bounds] = True
    joins = np.zeros(len(a), bool)
    first = np.zeros(len(codes) + 1, bool)
    first[bounds] = True
    body = ~space
    before = np.maximum(a - 1, 0)
    joins[body] = (codes[before[body]] == 32) & ~first[a[body]]
    starts, ends = [a[body] - joins[body]], [b[body]]
    wa, wb = a[space], b[space]
    final = last[wb]
    long = (wb - wa > 1) & ~final
    alone = ~final & (codes[wb - 1] != 32)
    starts += [wa[final], wa[long], wb[alone] - 1]
    ends += [wb[final], wb[long] - 1, wb[alone]]
    return np.concatenate(starts), np.concatenate(ends)


def separate_tokens(codes: np.ndarray, bounds: np.ndarray, chars: Characters) -> tuple[np.ndarray, np.ndarray]:
    """Runs of letters, runs of others, single numbers; white space dropped. In order of the text."""
    kind = chars.kind[codes]
    new = np.ones(len(kind) + 1, bool)
    np.not_equal(kind[1:], kind[:-1], out=new[1:-1])
    new[:-1] |= kind == NUMBER
    new[bounds] = True
    at = np.flatnonzero(new)
    a, b = at[:-1], at[1:]
    keep = kind[a] != SPACE
    return a[keep], b[keep]


class PairTable:
    """Open addressing from a pair of symbols to the rank and product of its merge."""

    def __init__(self, pairs: np.ndarray, product: np.ndarray):
        bits = max(4, int(len(pairs) * 4).bit_length())
        self.shift, self.mask = np.uint64(64 - bits), (1 << bits) - 1
        self.keys, self.rank = np.full(1 << bits, -1, np.int64), np.full(1 << bits, NONE, np.int64)
        self.product = product
        slots = self.slot(pairs)
        for rank, (key, s) in enumerate(zip(pairs.tolist(), slots.tolist(), strict=True)):
            while self.keys[s] != -1 and self.keys[s] != key:
                s = (s + 1) & self.mask
            if self.keys[s] == -1:
                self.keys[s], self.rank[s] = key, rank

    def slot(self, pairs: np.ndarray) -> np.ndarray:
        return ((pairs.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def ranks(self, pairs: np.ndarray) -> np.ndarray:
        slot = self.slot(pairs)
        seen = self.keys[slot]
        out = np.where(seen == pairs, self.rank[slot], NONE)
        open_ = np.flatnonzero((seen != pairs) & (seen != -1))
        while len(open_):
            slot[open_] = (slot[open_] + 1) & self.mask
            seen = self.keys[slot[open_]]
            hit = seen == pairs[open_]
            out[open_[hit]] = self.rank[slot[open_[hit]]]
            open_ = open_[~hit & (seen != -1)]
        return out


class Bpe:
    """A vocabulary file of the ``tokenizers`` library with a byte-level BPE model."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        vocab, end = spec["model"]["vocab"], spec["model"].get("end_of_word_suffix") or ""
        self.specials = {x["content"]: x["id"] for x in spec["added_tokens"]}
        chars = byte_chars()
        self.first = np.array([vocab[c] for c in chars], np.int64)
        self.final = np.array([vocab[c + end] for c in chars], np.int64)
        self.width = max(vocab.values()) + 1
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        keys = np.array([vocab[a] * self.width + vocab[b] for a, b in pairs], np.int64)
        self.table = PairTable(keys, np.array([vocab[a + b] for a, b in pairs], np.int64))
        self.split = re.compile("(" + "|".join(map(re.escape, self.specials)) + ")") if self.specials else None

    def encode(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words in a row and each word's number of ids."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        raw = np.frombuffer(b"".join(words), np.uint8)
        sym, ends = self.first[raw], np.cumsum(sizes)
        full = sizes > 0
        sym[ends[full] - 1] = self.final[raw[ends[full] - 1]]
        seq = np.repeat(np.arange(len(words)), sizes)
        done_sym, done_seq = [], []
        while len(sym):
            rank = np.full(len(sym), NONE, np.int64)
            inner = np.flatnonzero(seq[1:] == seq[:-1])
            rank[inner] = self.table.ranks(sym[inner] * self.width + sym[inner + 1])
            starts = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            best = np.repeat(np.minimum.reduceat(rank, starts), np.diff(np.append(starts, len(sym))))
            live = best != NONE
            if not live.all():
                done_sym.append(sym[~live]), done_seq.append(seq[~live])
                sym, seq, rank, best = sym[live], seq[live], rank[live], best[live]
            if not len(sym):
                break
            hit = rank == best
            place = np.flatnonzero(hit)
            if len(place) > 1:  # of places that overlap (the same symbol again and again) every second one
                new = np.concatenate([[True], np.diff(place) != 1])
                head = np.flatnonzero(new)
                nth = np.arange(len(place)) - np.repeat(head, np.diff(np.append(head, len(place))))
                place = place[nth % 2 == 0]
            sym[place] = self.table.product[rank[place]]
            keep = np.ones(len(sym), bool)
            keep[place + 1] = False
            sym, seq = sym[keep], seq[keep]
        if not done_sym:
            return np.zeros(0, np.int64), np.zeros(len(words), np.int64)
        sym, seq = np.concatenate(done_sym), np.concatenate(done_seq)
        order = np.argsort(seq, kind="stable")
        return sym[order], np.bincount(seq, minlength=len(words))


class Encoder:
    """Pre-tokens to ids with a bounded store of the words met before."""

    def __init__(self, path: str, tokens=leading_space_tokens, pattern: str = "", prepare=None, keep_ids: bool = False, most_words: int = 600_000):
        import regex

        self.bpe, self.chars, self.tokens, self.prepare, self.keep_ids, self.most_words = Bpe(path), Characters(), tokens, prepare, keep_ids, most_words
        self.pattern = regex.compile(pattern)
        self.clear()

    def clear(self) -> None:
        self.known: dict[int, int] = {}
        self.counts = np.zeros(0, np.int64)
        self.starts = np.zeros(0, np.int64)
        self.ids = np.zeros(0, np.uint32)

    def words(self, keys: np.ndarray, make) -> np.ndarray:
        """Numbers of the words with these distinct keys; make(places) gives the bytes of those not met before."""
        known = self.known
        got = np.fromiter((known.get(k, -1) for k in keys.tolist()), np.int64, len(keys))
        new = np.flatnonzero(got < 0)
        if len(new):
            if len(known) + len(new) > self.most_words and known:
                self.clear()
                return self.words(keys, make)
            ids, counts = self.bpe.encode(make(new))
            base = len(self.counts)
            known = self.known
            known.update(zip(keys[new].tolist(), range(base, base + len(new)), strict=True))
            self.counts = np.concatenate([self.counts, counts])
            if self.keep_ids:
                self.starts = np.concatenate([self.starts, len(self.ids) + np.cumsum(counts) - counts])
                self.ids = np.concatenate([self.ids, ids.astype(np.uint32)])
            got[new] = np.arange(base, base + len(new))
        return got

    def parts(self, texts: list[str]) -> tuple[list[str], list[int], list[tuple[int, int, int]]]:
        """Texts cut at special strings: pieces, their texts, and (place among pieces, text, id) of the specials."""
        if not self.bpe.split or not any(s in t for t in texts for s in self.bpe.specials if "<" in t):
            return texts, list(range(len(texts))), []
        pieces, owner, marks = [], [], []
        for i, t in enumerate(texts):
            for x in self.bpe.split.split(t):
                if x in self.bpe.specials:
                    marks.append((len(pieces), i, self.bpe.specials[x]))
                else:
                    pieces.append(x)
                    owner.append(i)
        return pieces, owner, marks

    def words_of(self, pieces: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Word numbers of all pieces in order, and the piece of each."""
        if self.prepare:
            pieces = list(map(self.prepare, pieces))
        odd = [i for i, t in enumerate(pieces) if "'" in t and CONTRACTIONS.search(t)]
        if odd:  # contractions bind before classes; such texts go through the pattern
            spelled = {i: self.pattern.findall(pieces[i]) for i in odd}
            plain = ["" if i in spelled else t for i, t in enumerate(pieces)]
        else:
            spelled, plain = {}, pieces
        codes, bounds = codes_of(plain)
        if len(codes):
            start, end = self.tokens(codes, bounds, self.chars)
            key = self.chars.hashes(self.chars.sums(codes), start, end)
        else:
            start = end = np.zeros(0, np.int64)
            key = np.zeros(0, np.uint64)
        piece = np.searchsorted(bounds, start, side="right") - 1
        if spelled:
            flat = [w for i in odd for w in spelled[i]]
            c2, b2 = codes_of(flat)
            key2 = self.chars.hashes(self.chars.sums(c2), b2[:-1], b2[1:]) if flat else np.zeros(0, np.uint64)
            piece = np.concatenate([piece, np.repeat(odd, [len(spelled[i]) for i in odd])]).astype(np.int64)
            key, start, end = np.concatenate([key, key2]), np.concatenate([start, b2[:-1] + len(codes)]), np.concatenate([end, b2[1:] + len(codes)])
            codes = np.concatenate([codes, c2])
        distinct, where, back = np.unique(key, return_index=True, return_inverse=True)
        raw = codes.astype(np.uint32, copy=False)
        make = lambda new: [raw[a:b].tobytes().decode("utf-32-le").encode() for a, b in zip(start[where[new]].tolist(), end[where[new]].tolist(), strict=True)]
        word = self.words(distinct, make)[back]
        if spelled:
            order = np.argsort(piece, kind="stable")
            word, piece = word[order], piece[order]
        return word, piece

    def count(self, texts: list[str]) -> np.ndarray:
        """Number of ids of each text."""
        pieces, owner, marks = self.parts(texts)
        word, piece = self.words_of(pieces)
        owner = np.asarray(owner, np.int64)
        out = np.bincount(owner[piece], self.counts[word], len(texts)).astype(np.int64) if len(word) else np.zeros(len(texts), np.int64)
        for _, i, _ in marks:
            out[i] += 1
        return out

    def encode(self, texts: list[str]) -> list[np.ndarray]:
        """Ids of each text."""
        pieces, owner, marks = self.parts(texts)
        word, piece = self.words_of(pieces)
        n = self.counts[word]
        at = np.repeat(self.starts[word] - (np.cumsum(n) - n), n) + np.arange(n.sum())
        flat = self.ids[at]
        per = np.bincount(piece, n, len(pieces)).astype(np.int64) if len(word) else np.zeros(len(pieces), np.int64)
        ends = np.cumsum(per)
        if not marks:
            return [flat[e - k : e] for e, k in zip(ends.tolist(), per.tolist(), strict=True)]
        out: list[list[np.ndarray]] = [[] for _ in texts]
        marks.sort()
        m = 0
        for j in range(len(pieces) + 1):
            while m < len(marks) and marks[m][0] == j:
                out[marks[m][1]].append(np.array([marks[m][2]], np.uint32))
                m += 1
            if j < len(pieces):
                out[owner[j]].append(flat[ends[j] - per[j] : ends[j]])
        return [np.concatenate(x) if x else np.zeros(0, np.uint32) for x in out]


def in_batches(texts: list[str], most: int = 1 << 20):
    """(from, to) of slices of about so many characters."""
    start = total = 0
    for i, t in enumerate(texts):
        total += len(t)
        if total >= most:
            yield start, i + 1
            start, total = i + 1, 0
    if start < len(texts):
        yield start, len(texts)
