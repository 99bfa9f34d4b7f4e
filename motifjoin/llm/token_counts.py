"""Token counts at every prefix of a text, without re-encoding.

``PrefixCounter`` keeps, for a piece, one row of dynamic programming per prefix (see ``merges``), from which it reads the
exact number of tokens of the piece cut there.  A stretch without blanks is parted where pieces begin however it is cut;
what lies between, if letters or symbols only, is one piece at every cut.  Stretches with marks that may combine with what
stands before are counted cut by cut.  Texts add the counts of their chunks up, so truncation and budget
questions are look-ups in sums.  Texts of any length are taken whole.  Null texts count as empty; empty texts have no tokens; repeated rows give repeated
results; an empty table gives an empty result; other columns of the input are not looked at.
"""

from __future__ import annotations

import re
import unicodedata
from bisect import bisect_right
from functools import lru_cache
from itertools import accumulate

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import resident, text_or_empty
from .merges import MEMO_LIMIT, START, reader, shared

#: Characters that str.split() takes for white space and the library does not.
_ODD = re.compile("[\x1c-\x1f]")
#: Chunks whose pieces are plain to see: Latin-1 letters, then perhaps punctuation.
_PLAIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,:;!?]*)")
_CUT = re.compile("[ \t\n\r]+")
_SHORT_FORM = re.compile("'(?:s|t|re|ve|m|ll|d)", re.IGNORECASE)
_CHUNK = re.compile("[^ \t\n\r]+")


@lru_cache(maxsize=70_000)
def kind(c: str) -> str:
    """L letter, N number, S symbol; O for characters whose neighbours may change them, or that are none of these."""
    k = unicodedata.category(c)[0]
    jamo = 0x1100 <= ord(c) < 0x1200 or 0xA960 <= ord(c) < 0xA980
    if ord(c) >= 0xD7A4 or jamo or c == "Σ" or len(c.lower()) != 1 or not unicodedata.is_normalized("NFC", c):
        return "O"
    return k if k in "LN" else "S" if k in "PS" else "O"


class PrefixCounter:
    def __init__(self, path: str):
        self.reader = reader(path)
        self.table = self.reader.table
        self._pieces: dict[str, int] = {}
        self._chunks: dict[str, int] = {}

    def piece_prefix_counts(self, piece: str) -> list[int]:
        """Tokens of piece[:0], piece[:1], ... piece, each taken as a whole piece."""
        return self.table.closings(piece)

    def learn_pieces(self, pieces) -> None:
        """Count new pieces in sorted order, so that a piece starts from the rows it shares with the one before."""
        known, table = self._pieces, self.table
        if len(known) >= MEMO_LIMIT:
            known.clear()
        before, rows = "", [START]
        for piece in sorted({p for p in pieces if p not in known}):
            del rows[shared(before, piece) + 1 :]
            before = piece + table.mark
            table.rows(before, rows)
            known[piece] = rows[-1][2]

    def split(self, chunk: str) -> list[str | None]:
        """Pieces of a chunk; None stands for a special string, which is one token."""
        m = _PLAIN.fullmatch(chunk)
        if m:
            word = m[1].lower() if chunk.isascii() else m[1].lower().translate(self.reader.plain)
            return [word, m[2]] if m[2] else [word]
        return [p for part, special in self.reader.segments(chunk) for p in ([None] if special is not None else self.reader.pieces(part))]

    def learn(self, chunks) -> None:
        """Count the chunks not known yet, all at once."""
        if len(self._chunks) >= MEMO_LIMIT:
            self._chunks.clear()
        split = {c: self.split(c) for c in chunks if c not in self._chunks}
        self.learn_pieces(p for pieces in split.values() for p in pieces if p is not None)
        known = self._pieces
        for c, pieces in split.items():
            self._chunks[c] = sum(1 if p is None else known[p] for p in pieces)

    def chunk_count(self, chunk: str) -> int:
        """Tokens of a stretch without blanks."""
        if chunk not in self._chunks:
            self.learn([chunk])
        return self._chunks[chunk]

    def chunks(self, text: str) -> list[str]:
        return [c for c in _CUT.split(text) if c] if _ODD.search(text) else text.split()

    def counts(self, texts: list[str]) -> list[int]:
        """Token counts of texts; the new chunks of all of them are learnt together."""
        cut = [self.chunks(t) for t in texts]
        self.learn(all_chunks := set().union(*cut))
        here = {c: self._chunks[c] for c in all_chunks}
        return [sum(map(here.__getitem__, chunks)) for chunks in cut]

    def count(self, text: str) -> int:
        return self.counts([text])[0]

    def prefix_counts(self, text: str) -> list[int]:
        """Tokens of text[:0], text[:1], ... text."""
        out, before = [0], 0
        at = 0
        for m in _CHUNK.finditer(text):
            out += [before] * (m.start() - at)
            chunk = m[0]
            out += [before + n for n in self.cut_counts(chunk)[1:]]
            before, at = out[-1], m.end()
        return out + [before] * (len(text) - at)

    def longest_prefix(self, text: str, budget: int) -> int:
        """Characters of the longest prefix with at most ``budget`` tokens."""
        spans = list(_CHUNK.finditer(text))
        self.learn({m[0] for m in spans})
        sums = list(accumulate(self.chunk_count(m[0]) for m in spans))
        k = bisect_right(sums, budget)
        if k == len(spans):
            return len(text)
        left, chunk = budget - (sums[k - 1] if k else 0), spans[k][0]
        return spans[k].start() + max(j for j, n in enumerate(self.cut_counts(chunk)) if n <= left)

    def anchors(self, chunk: str, kinds: str) -> list[int]:
        """Places where a piece begins in every prefix that reaches beyond them, from 0 to the end of the chunk."""
        inside, ends, at = set(), set(), 0
        for part, special in self.reader.segments(chunk):
            if special is not None:
                inside.update(range(at + 1, at + len(part)))
                ends.add(at + len(part))
            at += len(part)
        out = [0]
        for a in range(1, len(chunk)):
            x, y = kinds[a - 1], kinds[a]
            if a in inside or a < out[-1]:
                continue
            if a in ends:
                out.append(a)
            elif "O" in (x, y) or x == y != "N":
                continue
            elif x + y == "SL" and chunk[a - 1] == "'" and (a - 1 in ends or a == 1 or kinds[a - 2] != "S"):
                # A lone apostrophe may draw letters to itself; where it may not be alone nothing is known.
                if out[-1] == a - 1:
                    short = _SHORT_FORM.match(chunk, a - 1)
                    end = short.end() if short else a
                    if not kinds.startswith("O", end):
                        out.append(end)
            else:
                out.append(a)
        return out if out[-1] == len(chunk) else [*out, len(chunk)]

    def cut_counts(self, chunk: str) -> list[int]:
        """Tokens of chunk[:0], chunk[:1], ... chunk, a stretch without blanks."""
        kinds = "".join(map(kind, chunk))
        places = self.anchors(chunk, kinds)
        out = [0]
        for a, b in zip(places, places[1:], strict=False):
            before, part = out[-1], chunk[a:b]
            pieces = self.split(part) if len(set(kinds[a:b])) == 1 and kinds[a] in "LS" else []
            ends = list(accumulate(len(c.lower().encode()) for c in part))
            if len(pieces) == 1 and pieces[0] is not None and len(pieces[0]) == ends[-1]:
                closed = self.table.closings(pieces[0])
                out += [before + closed[e] for e in ends]
            else:
                out += [before + self._count_once(part[:j]) for j in range(1, len(part) + 1)]
        return out

    def _count_once(self, chunk: str) -> int:
        """Tokens of a stretch without blanks, without keeping the answer."""
        total = 0
        for piece in self.split(chunk):
            if piece is None:
                total += 1
            else:
                self.table.rows(piece + self.table.mark, rows := [START])
                total += rows[-1][2]
        return total


def counter(path: str) -> PrefixCounter:
    return resident(("counter", path), lambda: PrefixCounter(path))


def count_tokens(docs: DataFrame, tokenizer: str, limit: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_bytes, n_tokens, over_limit and cut_chars, the length of the longest prefix within ``limit`` tokens."""

    def run(batches):
        c = counter(tokenizer)
        for b in batches:
            n_tokens, cut = [], []
            texts = b["text"].tolist()
            for at in range(0, len(texts), 2048):
                part = texts[at : at + 2048]
                n_tokens += (counts := c.counts(part))
                cut += [len(t) if n <= limit else c.longest_prefix(t, limit) for t, n in zip(part, counts, strict=True)]
            yield pd.DataFrame({id_col: b[id_col], "n_bytes": b["n_bytes"], "n_tokens": n_tokens, "cut_chars": cut})

    text = text_or_empty(text_col)
    narrow = docs.select(F.col(id_col).cast("long").alias(id_col), F.octet_length(text).cast("long").alias("n_bytes"), text.alias("text"))
    counted = narrow.mapInPandas(run, f"{id_col} long, n_bytes long, n_tokens long, cut_chars long")
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
