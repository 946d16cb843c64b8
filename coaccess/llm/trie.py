"""Words of a byte-level vocabulary, encoded or scored along the shared prefixes of a trie.

The trie is kept in its sorted form: distinct words in byte order are its root-to-leaf paths, and the
longest common prefix of neighbours says how far the depth-first walk backs up. A stack holds one state
for each byte of the current path, so a prefix shared by many words is worked out once, and the walk
needs no node objects.
"""

from __future__ import annotations

import json
import math

import regex

#: Fixed value: the splitting pattern of byte-level vocabularies of this kind.
PRE_TOKENS = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""

#: Distinct words whose result is remembered between chunks, and the longest such word.
REMEMBERED, LONGEST_REMEMBERED = 250_000, 64


def byte_alphabet() -> dict[str, int]:
    """Printable stand-in character -> byte: printable bytes stand for themselves, others follow from U+0100 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    others = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(others)}


class Vocabulary:
    """Tables of a byte-level BPE file of the tokenizers library."""

    def __init__(self, text: str):
        spec, alphabet = json.loads(text), byte_alphabet()
        raw = {t: bytes(alphabet[c] for c in t) for t in spec["model"]["vocab"]}
        ids = spec["model"]["vocab"]
        self.specials = {t["content"]: t["id"] for t in spec.get("added_tokens", [])}
        self.bytes_of = {ids[t]: b for t, b in raw.items()} | {i: t.encode() for t, i in self.specials.items()}
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in spec["model"]["merges"]]
        #: (left, right) -> rank, and merged id -> (left, right, rank)
        self.rank = {(ids[a], ids[b]): r for r, (a, b) in enumerate(merges)}
        self.made_of = {ids[a + b]: (ids[a], ids[b], r) for r, (a, b) in reversed(list(enumerate(merges)))}
        reachable = set(self.made_of) | {i for i, b in self.bytes_of.items() if len(b) == 1 and i not in self.specials.values()}
        self.pieces = {self.bytes_of[i]: i for i in reachable}
        self.longest = max(map(len, self.pieces))

    def splitter(self):
        """``f(text)`` -> words; a special token of the vocabulary comes as ``(id,)``."""
        words = regex.compile(PRE_TOKENS).findall
        if not self.specials:
            return words
        special = regex.compile("(" + "|".join(map(regex.escape, sorted(self.specials, key=len, reverse=True))) + ")")

        def split(text: str) -> list:
            if not any(s in text for s in self.specials):
                return words(text)
            out: list = []
            for i, part in enumerate(special.split(text)):
                out.extend([(self.specials[part],)] if i % 2 else words(part))
            return out

        return split


def shared_prefix(a: bytes, b: bytes) -> int:
    n, least = 0, min(len(a), len(b))
    if a[:least] == b[:least]:
        return least
    while a[n] == b[n]:
        n += 1
    return n


class MergeTrie:
    """Exact merge-order encoding by last-token states.

    The encoding of a prefix ends in exactly one token; what stands before that token is the encoding of the
    shorter prefix. So the state of a trie node is the last token of its prefix, found among the tokens that
    end there as the one that no merge across its left border would have broken up.
    """

    def __init__(self, vocabulary: Vocabulary):
        self.v, self.size = vocabulary, {i: len(b) for b, i in vocabulary.pieces.items()}
        self.borders: dict[int, bool] = {}
        self.edges: dict[tuple[int, int], list[tuple[int, float]]] = {}

    def edge(self, token: int, side: int) -> list[tuple[int, float]]:
        """Tokens at one border of ``token`` while it is being merged, each with the rank that ends its life."""
        got = self.edges.get((token, side))
        if got is None:
            got, ends = [], math.inf
            at: int | None = token
            while at is not None:
                got.append((at, ends))
                parts = self.v.made_of.get(at)
                at, ends = (parts[side], parts[2]) if parts else (None, 0)
            self.edges[token, side] = got
        return got

    def holds(self, left: int, right: int) -> bool:
        """No merge joins the two across their border; of two equal merges the one further left comes first."""
        rank = self.v.rank.get
        for x, x_ends in self.edge(left, 1):
            for y, y_ends in self.edge(right, 0):
                r = rank((x, y))
                if r is not None and r < x_ends and r <= y_ends:
                    return False
        return True

    def encode(self, words) -> dict[bytes, tuple[int, ...]]:
        out, last, before = {}, [], b""
        piece, size, longest, borders, holds = self.v.pieces.get, self.size, self.v.longest, self.borders, self.holds
        for word in sorted(words):
            del last[shared_prefix(before, word) :]
            for depth in range(len(last) + 1, len(word) + 1):
                start = depth - longest if depth > longest else 0
                while True:
                    token = piece(word[start:depth])
                    if token is not None:
                        if not start:
                            break
                        key = last[start - 1] << 32 | token
                        fits = borders.get(key)
                        if fits is None:
                            if len(borders) > 250_000:
                                borders.clear()
                            fits = borders[key] = holds(last[start - 1], token)
                        if fits:
                            break
                    start += 1
                last.append(token)
            tokens, depth = [], len(word)
            while depth:
                tokens.append(last[depth - 1])
                depth -= size[tokens[-1]]
            out[word] = tuple(reversed(tokens))
            before = word
        return out


class UnigramTrie:
    """Best unigram segmentation: a forward score and a token count for each prefix in the trie.

    A token's log-probability falls with its place in the vocabulary (Zipf's law with ``shift``); ties go to
    fewer tokens. All single bytes are in the vocabulary, so every word has a segmentation.
    """

    def __init__(self, vocabulary: Vocabulary, shift: float = 2.7):
        order = sorted(vocabulary.pieces.values())
        total = math.log(sum(1 / (r + shift) for r in range(len(order))))
        score = {i: -math.log(r + shift) - total for r, i in enumerate(order)}
        self.score = {b: score[i] for b, i in vocabulary.pieces.items()}
        self.longest = vocabulary.longest

    def encode(self, words) -> dict[bytes, int]:
        out, best, count, before = {}, [0.0], [0], b""
        score, longest = self.score.get, self.longest
        for word in sorted(words):
            keep = shared_prefix(before, word) + 1
            del best[keep:], count[keep:]
            for depth in range(keep, len(word) + 1):
                top, n = -math.inf, 0
                for start in range(max(0, depth - longest), depth):
                    s = score(word[start:depth])
                    if s is not None:
                        s += best[start]
                        if s > top or (s == top and count[start] + 1 < n):
                            top, n = s, count[start] + 1
                best.append(top)
                count.append(n)
            out[word] = count[len(word)]
            before = word
        return out


class WordCache:
    """Results of a trie by word; each chunk's new distinct words go through the trie together."""

    def __init__(self, trie, of_special):
        self.trie, self.of_special, self.known = trie, of_special, {}

    def look_up(self, texts: list[list]) -> dict:
        """A table that holds every word of ``texts``."""
        if len(self.known) > REMEMBERED:
            self.known = {}
        known = self.known
        new = set().union(*texts).difference(known)
        fresh = {w: self.of_special(w) for w in new if isinstance(w, tuple)}
        as_bytes = {w.encode("utf-8", "replace"): w for w in new if not isinstance(w, tuple)}
        fresh |= {as_bytes[b]: r for b, r in self.trie.encode(as_bytes).items()}
        odd = {w: r for w, r in fresh.items() if len(w) > LONGEST_REMEMBERED}
        known.update((w, r) for w, r in fresh.items() if w not in odd)
        return known | odd if odd else known
