"""Byte-pair merges as a left-to-right dynamic programme over prefixes.

The encoding of a piece is fixed once the last token of each of its prefixes is known: the encoding of a prefix that ends
in token ``t`` is the encoding of what stands before ``t``, followed by ``t``.  Among the vocabulary entries that end at a
position exactly one can follow the last token of the shorter prefix, namely the one whose border with it no merge ever
crosses.  Hence one table row per prefix gives its last token and its token count, and prefixes that several words share
need their rows only once.
"""

from __future__ import annotations

import json

import ahocorasick
from tokenizers import Tokenizer

#: Entries a memo may hold before it is emptied; bounds a worker's memory, never the results.
MEMO_LIMIT = 300_000
#: Stands for an end-of-word suffix behind the characters of a piece; byte-level pieces never hold it.
MARK = "\x00"


class MergeTable:
    """Vocabulary and ranked merges of a BPE file, with the border test of two tokens."""

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        self.rank: dict[tuple[str, str], int] = {}
        self.parts: dict[str, tuple[str, str, int]] = {}
        for r, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.rank[a, b] = r
            self.parts.setdefault(a + b, (a, b, r))
        self.names: dict[int, str] = {i: t for t, i in self.vocab.items()}
        self._left: dict[str, list[tuple[str, int]]] = {}
        self._right: dict[str, list[tuple[str, int]]] = {}
        #: Tokens that merging can produce at all; those whose own characters merge otherwise never occur.
        self.live: dict[str, int] = {}
        for t in sorted(self.vocab, key=lambda t: self.parts[t][2] if t in self.parts else -1):
            cut = self.parts.get(t)
            if cut is None or (cut[0] in self.live and cut[1] in self.live and self._crossing(cut[0], cut[1]) == cut[:2]):
                self.live[t] = self.vocab[t]
        #: Finds all live tokens in a piece; MARK stands for the end-of-word suffix.
        self.finder = ahocorasick.Automaton()
        for t, i in self.live.items():
            key = t[: -len(self.suffix)] + MARK if self.suffix and t.endswith(self.suffix) else t
            self.finder.add_word(key, i << 9 | len(key))
        self.finder.make_automaton()
        self.mark = MARK if self.suffix else ""
        self._border: dict[int, bool] = {}
        #: Characters of the longest token that ends a piece; None until asked for.
        self.longest: int | None = None

    def _spine(self, token: str, side: int) -> list[tuple[str, int]]:
        """What stands at one edge of the token over time, each with the rank of the merge that swallows it."""
        memo = self._right if side else self._left
        known = memo.get(token)
        if known is None:
            chain, until, x = [], 1 << 60, token
            while True:
                chain.append((x, until))
                cut = self.parts.get(x)
                if cut is None:
                    break
                x, until = cut[side], cut[2]
            known = memo[token] = chain[::-1]
        return known

    def _crossing(self, a: str, b: str) -> tuple[str, str] | None:
        """The first pair that merges over the border of two tokens put side by side."""
        left, right = self._spine(a, 1), self._spine(b, 0)
        i = j = 0
        while True:
            (x, gone_x), (y, gone_y) = left[i], right[j]
            r = self.rank.get((x, y))
            # At equal ranks the leftmost pair goes first: x may leave in time, y may not.
            if r is not None and r < gone_x and r <= gone_y:
                return x, y
            if gone_x == gone_y == 1 << 60:
                return None
            if gone_x <= gone_y:
                i += 1
            else:
                j += 1

    def border(self, a: int, b: int) -> bool:
        """True if merging the characters of tokens ``a`` and ``b`` together still ends in these two."""
        known = self._border.get(a << 20 | b)
        if known is None:
            if len(self._border) >= 2 * MEMO_LIMIT:
                self._border.clear()
            known = self._border[a << 20 | b] = self._crossing(self.names[a], self.names[b]) is None
        return known

    def rows(self, piece: str, last: list[tuple[int, int, int]]) -> None:
        """Extend ``last`` to one row per prefix of ``piece``: (last token, where it starts, tokens so far)."""
        borders, have = self._border, len(last)
        for at, found in self.finder.iter(piece):
            if at + 1 != have:
                if at < have:
                    continue
                break
            token, start = found >> 9, have - (found & 511)
            if start:
                before = last[start]
                fits = borders.get(before[0] << 20 | token)
                if fits is None:
                    fits = self.border(before[0], token)
                if not fits:
                    continue
                last.append((token, start, before[2] + 1))
            else:
                last.append((token, 0, 1))
            have += 1
        if have != len(piece) + 1:
            raise ValueError(f"no token ends at {have} of {piece!r}")

    def closings(self, piece: str) -> list[int]:
        """Tokens of piece[:0], piece[:1], ... piece, each taken as a whole piece, from one pass over the piece."""
        self.rows(piece, rows := [START])
        if not self.mark:
            return [r[2] for r in rows]
        if self.longest is None:
            self.longest = max(len(t) for t in self.live if t.endswith(self.suffix)) - len(self.suffix)
        counts = [0]
        for end in range(1, len(piece) + 1):
            for start in range(max(0, end - self.longest), end):
                token = self.live.get(piece[start:end] + self.suffix)
                if token is not None and (not start or self.border(rows[start][0], token)):
                    counts.append(rows[start][2] + 1)
                    break
            else:
                raise ValueError(f"no token closes {piece[:end]!r}")
        return counts

    @staticmethod
    def unwind(last: list[tuple[int, int, int]]) -> list[int]:
        """Token ids of a piece from the rows of its prefixes."""
        row = last[-1]
        ids = [row[0]]
        while row[1]:
            row = last[row[1]]
            ids.append(row[0])
        return ids[::-1]


def shared(a: str, b: str) -> int:
    """Length of the common prefix."""
    n = 0
    for x, y in zip(a, b, strict=False):
        if x != y:
            break
        n += 1
    return n


#: The row of the empty prefix.
START = (-1, 0, 0)


def _byte_names() -> dict[int, str]:
    """The printable stand-ins of byte-level vocabularies: printable Latin-1 keeps its place, the rest follows from 256 on."""
    keep = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    rest = [b for b in range(256) if b not in keep]
    return {b: chr(b) for b in keep} | {b: chr(256 + k) for k, b in enumerate(rest)}


BYTE_NAMES = _byte_names()


class Reader:
    """Cuts texts into pieces exactly as the library does, with its own normaliser and splitter."""

    def __init__(self, path: str):
        self.table = MergeTable(path)
        library = Tokenizer.from_file(path)
        self.normalizer, self.splitter = library.normalizer, library.pre_tokenizer
        with open(path, encoding="utf-8") as f:
            self.special = {t["content"]: t["id"] for t in json.load(f)["added_tokens"]}

        self.plain = {c: "".join(BYTE_NAMES[b] for b in chr(c).encode()) for c in range(0x20, 0x100)}

    def segments(self, text: str) -> list[tuple[str, int | None]]:
        """The text cut at special strings: (ordinary text, None) or (special string, id)."""
        out: list[tuple[str, int | None]] = []
        while text:
            hits = [(text.find(s), -len(s), s) for s in self.special if s in text]
            if not hits:
                out.append((text, None))
                break
            at, _, s = min(hits)
            if at:
                out.append((text[:at], None))
            out.append((s, self.special[s]))
            text = text[at + len(s) :]
        return out

    def pieces(self, ordinary: str) -> list[str]:
        if self.normalizer is not None:
            ordinary = self.normalizer.normalize_str(ordinary)
        return [p for p, _ in self.splitter.pre_tokenize_str(ordinary)]


def reader(path: str) -> Reader:
    return Reader(path)
