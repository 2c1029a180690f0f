"""Word-level BPE by speculation and verification.

The vocabulary file fixes normalisation (NFC, white space runs to one blank, lower
case), the word pattern and the ranked merges.  No alternative of the word pattern
matches white space, so every white-space-free chunk of a text is encoded by itself
and bounded caches of chunks and words carry most of the work.

New words are handled in batches:

1. *speculate*: greedy longest match against the vocabulary proposes tokens;
2. *verify*: one vectorised pass tests every distinct adjacent token pair.  Ranked
   merging yields a segmentation if and only if it yields each of its adjacent pairs,
   and a pair holds if, undoing the merges of the two tokens that meet at the border
   from the latest to the earliest, no merge across the border was due earlier;
3. *merge*: only words with a failing pair (or a token that ranked merging cannot
   reach) are merged exactly.  A compiled rank-ordered merger does this for many words
   at once; it joins by the text of the product, not by its listed halves, so its
   result is verified in the same way, and what still fails is merged one ranked merge
   after another.
"""

from __future__ import annotations

import json
import unicodedata

import numpy as np
import regex
import tiktoken

#: White space as the vocabulary's library defines it.
SPACES = r"\t\n\x0b\x0c\r \x85\xa0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000"
_PYTHON_ONLY_SPACE = regex.compile("[\x1c-\x1f]")
_CHUNKS = regex.compile(f"[^{SPACES}]+")
#: Marks that end many chunks; after letters each is a word of its own.
MARKS = ".,;:!?"
_BASE = 0x7FFFFFFF


def byte_alphabet() -> list[str]:
    """The printable character that stands for each byte: itself if printable, else 256 and up in order."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    table, spare = {b: chr(b) for b in shown}, 256
    for b in range(256):
        if b not in table:
            table[b] = chr(spare)
            spare += 1
    return [table[b] for b in range(256)]


class WordBpe:
    """Encoder and decoder for one vocabulary file; caches are bounded by entry counts.

    Chunks hold all words, too, so that a renewal keeps these and loses only chunks of several words.
    """

    def __init__(self, path: str, max_chunks: int = 400_000, max_words: int = 200_000, speculate: bool = True):
        self.speculate = speculate
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.suffix = model["end_of_word_suffix"]
        self.vocab: dict[str, int] = model["vocab"]
        self.specials = {t["content"]: t["id"] for t in spec["added_tokens"]}
        size = max([*self.vocab.values(), *self.specials.values()]) + 1
        self.tokens = [""] * size
        for t, i in [*self.vocab.items(), *self.specials.items()]:
            self.tokens[i] = t
        pattern = spec["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"].replace(r"\s", SPACES)
        self._find = regex.compile(pattern).findall
        self._special = regex.compile("(" + "|".join(map(regex.escape, self.specials)) + ")")
        self._letters = byte_alphabet()
        # merges: rank by pair, halves and rank by product
        self._rank: dict[tuple[int, int], tuple[int, int]] = {}
        left, right = np.full(size, -1, np.int64), np.full(size, -1, np.int64)
        born = np.full(size, -1, np.int64)
        keys, ranks = [], []
        for r, (a, b) in enumerate(tuple(m) if isinstance(m, list) else m.split(" ") for m in model["merges"]):
            x, y, z = self.vocab[a], self.vocab[b], self.vocab[a + b]
            if (x, y) not in self._rank:
                self._rank[x, y] = (r, z)
                keys.append(x * size + y)
                ranks.append(r)
            if born[z] < 0:
                left[z], right[z], born[z] = x, y, r
        order = np.argsort(np.array(keys, np.int64))
        self._pair_keys, self._pair_ranks = np.array(keys, np.int64)[order], np.array(ranks, np.int64)[order]
        self._left, self._right, self._born, self._size = left, right, born, size
        # Greedy candidates: inner tokens by their text, closing tokens by text without the suffix.
        n = len(self.suffix)
        self._inner = {t: i for t, i in self.vocab.items() if not t.endswith(self.suffix)}
        self._closing = {t[:-n]: i for t, i in self.vocab.items() if t.endswith(self.suffix)}
        self._reach: dict[str, int] = {}  # longest inner token by its first three letters
        for t in self._inner:
            self._reach[t[:3]] = max(self._reach.get(t[:3], 2), len(t))
        self._longest_closing = max(map(len, self._closing))
        self._sound = np.zeros(size, bool)  # tokens that merging their own letters yields
        self._sound[:] = [not t or i in self.specials.values() or self.merge(t) == [i] for i, t in enumerate(self.tokens)]
        self._compiled = self._compile()
        self._seen_pairs, self._seen_fine = np.array([-1], np.int64), np.array([False])
        self._words: dict[str, bytes] = {}
        self._chunks: dict[str, bytes] = {}
        self._max_chunks, self._max_words = max_chunks, max_words
        self.merged = self.seen = 0

    # -- exact merging ---------------------------------------------------------------------------
    def merge(self, spelled: str) -> list[int]:
        """Ranked merging of a word in byte letters; a trailing suffix makes its last letter a closing one."""
        closing = spelled.endswith(self.suffix)
        body = spelled[: -len(self.suffix)] if closing else spelled
        if not body:
            return [self.vocab[spelled]] if spelled in self.vocab else []
        ids = [self.vocab[c] for c in body]
        if closing:
            ids[-1] = self.vocab[body[-1] + self.suffix]
        rank = self._rank
        while len(ids) > 1:
            found = [rank.get(p) for p in zip(ids, ids[1:])]
            best = min((f for f in found if f), default=None)
            if best is None:
                break
            out, i, last = [], 0, len(ids) - 1
            while i <= last:
                if i < last and found[i] is not None and found[i][0] == best[0]:
                    out.append(best[1])
                    i += 2
                else:
                    out.append(ids[i])
                    i += 1
            ids = out
        return ids

    def _compile(self) -> tiktoken.Encoding:
        """A merger over bytes in which a zero byte stands for the suffix; rows: letters, closing letters, merges."""
        byte = {c: bytes([b]) for b, c in enumerate(self._letters)}
        ranks = {v: r for r, v in enumerate(byte.values())}
        back = [self.vocab[c] for c in byte]
        for c, v in byte.items():
            ranks[v + b"\0"] = len(ranks)
            back.append(self.vocab[c + self.suffix])
        n = len(self.suffix)
        for r, z in sorted((r, z) for r, z in self._rank.values()):
            t = self.tokens[z]
            v = b"".join(map(byte.__getitem__, t[:-n])) + b"\0" if t.endswith(self.suffix) else b"".join(map(byte.__getitem__, t))
            if v not in ranks:
                ranks[v] = len(ranks)
                back.append(z)
        self._back = np.array(back, np.int64)
        self._ends = np.array([self.tokens[i].endswith(self.suffix) for i in back])
        return tiktoken.Encoding("words", pat_str=r"[^\n]+", mergeable_ranks=ranks, special_tokens={})

    def _merge_flat(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, list[int]]:
        """Compiled merging of words without a zero byte: their ids, where each word's end, and the words that fail the check."""
        flat = np.array(self._compiled.encode_ordinary("\0\n".join(words) + "\0"), np.int64)
        cuts = np.flatnonzero(self._ends[flat]) + 1
        ids = self._back[flat]
        owner = np.repeat(np.arange(len(cuts)), np.diff(cuts, prepend=0))
        return ids, cuts, np.flatnonzero(self._failing(ids, owner, len(words))).tolist()

    def _merge_word(self, word: str) -> list[int]:
        return self.merge("".join([self._letters[c] for c in word.encode("utf-8")]) + self.suffix)

    def _merge_many(self, words: list[str]) -> list[list[int]]:
        """Exact merging of words without a zero byte."""
        ids, cuts, bad = self._merge_flat(words)
        out = [ids[i:j].tolist() for i, j in zip([0, *cuts[:-1].tolist()], cuts.tolist())]
        for i in bad:
            out[i] = self._merge_word(words[i])
        return out

    # -- speculation -----------------------------------------------------------------------------
    def _guess(self, body: str) -> list[int]:
        out, i, n = [], 0, len(body)
        inner, closing, reach, most_closing = self._inner, self._closing, self._reach, self._longest_closing
        while i < n:
            rest = n - i
            if rest <= most_closing and (t := closing.get(body[i:])) is not None:
                out.append(t)
                break
            j = min(rest - 1, reach.get(body[i : i + 3], 2))
            while j > 1 and (t := inner.get(body[i : i + j])) is None:
                j -= 1
            if j <= 1:
                t, j = inner[body[i]], 1
            out.append(t)
            i += j
        return out

    # -- verification ----------------------------------------------------------------------------
    def pairs_hold(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether ranked merging of the letters of (a, b) yields exactly (a, b), for arrays of sound tokens."""
        a, b = a.astype(np.int64), b.astype(np.int64)
        holds, live = np.ones(len(a), bool), np.arange(len(a))
        due = np.full(len(a), _BASE, np.int64)  # a crossing merge of a lower rank comes first
        while len(live):
            key = a[live] * self._size + b[live]
            at = np.minimum(np.searchsorted(self._pair_keys, key), len(self._pair_keys) - 1)
            crosses = (self._pair_keys[at] == key) & (self._pair_ranks[at] < due[live])
            holds[live[crosses]] = False
            live = live[~crosses]
            ra, rb = self._born[a[live]], self._born[b[live]]
            going = (ra >= 0) | (rb >= 0)
            live, ra, rb = live[going], ra[going], rb[going]
            on_left = ra > rb  # equal ranks are applied left to right, so the right one is undone first
            x, y = live[on_left], live[~on_left]
            due[x], due[y] = ra[on_left], rb[~on_left] + 1
            a[x], b[y] = self._right[a[x]], self._left[b[y]]
        return holds

    def encode_words(self, words: list[str], speculate: bool = True) -> list[list[int]]:
        """Ids of words as the pattern finds them (normalised, without suffix)."""
        if not speculate and not any("\0" in w for w in words):
            return self._merge_many(words)
        letters = self._letters
        bodies = [w if w.isascii() and w.isprintable() else "".join([letters[c] for c in w.encode("utf-8")]) for w in words]
        guesses = list(map(self._guess, bodies))
        sizes = np.fromiter(map(len, guesses), np.int64, len(guesses))
        flat = np.array([t for g in guesses for t in g], np.int64)
        bad = self._failing(flat, np.repeat(np.arange(len(words)), sizes), len(words))
        again = np.flatnonzero(bad).tolist()
        odd = [i for i in again if "\0" in words[i]]
        again = [i for i in again if "\0" not in words[i]] if odd else again
        if again:
            for i, ids in zip(again, self._merge_many([words[i] for i in again])):
                guesses[i] = ids
        for i in odd:
            guesses[i] = self.merge(bodies[i] + self.suffix)
        self.seen += len(words)
        self.merged += len(again) + len(odd)
        return guesses

    def _failing(self, flat: np.ndarray, owner: np.ndarray, n: int) -> np.ndarray:
        """Which of n words, given as flat ids and their owners, have an unsound token or a pair that fails."""
        bad = np.zeros(n, bool)
        bad[owner[~self._sound[flat]]] = True
        inside = owner[1:] == owner[:-1]
        keys, back = np.unique(flat[:-1][inside] * self._size + flat[1:][inside], return_inverse=True)
        at = np.minimum(np.searchsorted(self._seen_pairs, keys), len(self._seen_pairs) - 1)
        old = self._seen_pairs[at] == keys
        fine = self._seen_fine[at]
        if not old.all():
            fresh = keys[~old]
            fine[~old] = self.pairs_hold(fresh // self._size, fresh % self._size)
            if len(self._seen_pairs) > 2_000_000:
                self._seen_pairs, self._seen_fine = keys, fine
            else:
                put = np.searchsorted(self._seen_pairs, fresh)
                self._seen_pairs, self._seen_fine = np.insert(self._seen_pairs, put, fresh), np.insert(self._seen_fine, put, fine[~old])
        bad[owner[1:][inside][~fine[back]]] = True
        return bad

    # -- texts -----------------------------------------------------------------------------------
    def _pack(self, words: list[str]) -> list[bytes]:
        """Ids of words as bytes (uint16), which the garbage collector need not visit."""
        if self.speculate or any("\0" in w for w in words):
            ids = self.encode_words(words, self.speculate)
            flat, ends = np.array([t for x in ids for t in x], "<u2"), np.cumsum(list(map(len, ids)))
            again = []
        else:
            flat, ends, again = self._merge_flat(words)
        raw, at = flat.astype("<u2").tobytes(), (2 * ends).tolist()
        out = [raw[i:j] for i, j in zip([0, *at[:-1]], at)]
        for i in again:
            out[i] = np.array(self._merge_word(words[i]), "<u2").tobytes()
        return out

    def _learn(self, chunks: list[str]) -> None:
        """Enters chunks, which are normalised already: letters alone, letters and one mark, and others that the pattern cuts."""
        words, pack = self._words, self._chunks
        alone, marked, rest = [], [], []
        for c in chunks:
            (alone if c.isalpha() else marked if c[-1] in MARKS and c[:-1].isalpha() else rest).append(c)
        found = list(map(self._find, rest))
        fresh = set(alone)
        fresh.update([c[:-1] for c in marked], MARKS, *found)
        fresh = list(fresh.difference(words))
        if fresh:
            new = dict(zip(fresh, self._pack(fresh)))
            words.update(new)
            pack.update(new)
        have = words.__getitem__
        for c in marked:
            pack[c] = have(c[:-1]) + have(c[-1])
        for c, ws in zip(rest, found):
            pack[c] = b"".join(map(have, ws))

    def _renew(self) -> None:
        """Lets go of chunks of several words, and of the words themselves where they alone are many."""
        if len(self._words) > self._max_words:
            self._words.clear()
        self._chunks.clear()
        self._chunks.update(self._words)

    def forget(self) -> None:
        """Lets go of all chunks and words."""
        self._words.clear()
        self._renew()

    @staticmethod
    def _normal(text: str) -> str:
        """Composed and in lower case; neither reaches over white space, so a chunk's form does not hang on its neighbours."""
        if not text.isascii():
            text = unicodedata.normalize("NFC", text).replace("Σ", "σ")  # one character at a time, so no final form
        return text.lower()

    def _parts(self, text: str) -> list[tuple[bool, str]]:
        if "<|" not in text:
            return [(False, text)]
        return [(bool(k % 2), p) for k, p in enumerate(self._special.split(text)) if p]

    def _split(self, text: str) -> list[str]:
        return _CHUNKS.findall(text) if _PYTHON_ONLY_SPACE.search(text) else text.split()

    def encode_batch(self, texts: list[str | None]) -> list[np.ndarray]:
        """Ids (uint16) of whole texts; a null text is empty."""
        if len(self._chunks) > self._max_chunks:  # between batches only, so that a batch finds all its chunks
            self._renew()
        cut = [[(s, p if s else self._split(self._normal(p))) for s, p in self._parts(t or "")] for t in texts]
        fresh = set().union(*[p for parts in cut for s, p in parts if not s]).difference(self._chunks)
        if fresh:
            self._learn(list(fresh))
        have, out = self._chunks.__getitem__, []
        pack = lambda s, p: np.array([self.specials[p]], "<u2").tobytes() if s else b"".join(map(have, p))
        for parts in cut:
            raw = pack(*parts[0]) if len(parts) == 1 else b"".join([pack(*x) for x in parts])
            out.append(np.frombuffer(raw, "<u2"))
        return out

    def decode(self, ids) -> str:
        """The file names no decoder, so tokens are joined by blanks, special ones included."""
        return " ".join(map(self.tokens.__getitem__, ids))
