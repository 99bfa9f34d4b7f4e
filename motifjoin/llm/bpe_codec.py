"""BPE encoding and decoding through a trie of distinct pieces.

The distinct pieces of a batch go into a trie; a depth-first walk carries the last token of each prefix down the
branches, so a prefix that many words share is worked out once (see ``merges``).  Texts of any length are taken whole.  Null texts count as empty; an empty
text has no tokens, its id list is empty and so is its decoded text; repeated rows give repeated results; an empty table
gives an empty result; other columns of the input are not looked at.
"""

from __future__ import annotations

import re
from hashlib import sha256

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import resident, text_or_empty
from .merges import BYTE_NAMES, MEMO_LIMIT, START, reader, shared

#: Where cutting before every blank would change the split: a blank amid white space, or at the end after white space.
_UNSAFE = re.compile(r"\s \s|\s \Z")
#: Chunks whose pieces are plain to see: Latin-1 letters, then perhaps punctuation.
_PLAIN = re.compile(r"([A-Za-zÀ-ÖØ-öø-ÿ]+)([.,:;!?]*)")
_SAFE_CUT = re.compile(r"(?<=\S)(?= \S)")


class PieceTrie:
    """A path-compressed trie in preorder: the sorted pieces, each with the depth at which it leaves the one before."""

    def __init__(self, pieces, mark: str = ""):
        self.pieces = sorted(p + mark for p in set(pieces))
        self.leaves_at = list(map(shared, ["", *self.pieces], self.pieces))
        self.mark = len(mark)

    def encode(self, table) -> dict[str, list[int]]:
        """Token ids of every piece: a depth-first walk that holds the rows of the path it stands on."""
        out: dict[str, list[int]] = {}
        rows = [START]
        for depth, piece in zip(self.leaves_at, self.pieces, strict=True):
            del rows[depth + 1 :]
            table.rows(piece, rows)
            out[piece[: len(piece) - self.mark]] = table.unwind(rows)
        return out


class TrieCodec:
    def __init__(self, path: str):
        self.reader = reader(path)
        self.table = self.reader.table
        symbols = {name: b for b, name in BYTE_NAMES.items()}
        self.bytes_of = {i: bytes(symbols[ch] for ch in t) for t, i in self.table.vocab.items() if all(ch in symbols for ch in t)}
        self.bytes_of |= {i: s.encode() for s, i in self.reader.special.items()}
        self._names = {i: str(i) for i in self.bytes_of}
        #: Piece to its ids as text.
        self._pieces: dict[str, str] = {}
        #: Chunk (without its leading blank) to its ids as text.
        self._chunks: dict[str, str] = {}
        #: Pieces and chunks whose ids decode to other bytes than they were made from.
        self._changed_pieces: set[str] = set()
        self._changed: dict[str, bytes] = {}

    def learn(self, pieces) -> None:
        """Encode the pieces not known yet, all in one trie, and decode them again."""
        known, names, spelled = self._pieces, self._names.__getitem__, self.table.names.__getitem__
        if len(known) >= MEMO_LIMIT:
            known.clear()
        fresh = {p for p in pieces if p not in known}
        if fresh:
            for p, ids in PieceTrie(fresh, self.table.mark).encode(self.table).items():
                known[p] = ",".join(map(names, ids))
                if "".join(map(spelled, ids)) != p:
                    self._changed_pieces.add(p)

    def ids_of(self, pieces) -> list[int]:
        return [int(i) for p in pieces for i in self._pieces[p].split(",")]

    def decode(self, ids) -> str:
        return b"".join(map(self.bytes_of.__getitem__, ids)).decode("utf-8", "replace")

    def encode_batch(self, texts: list[str]) -> list[list[int]]:
        split = [[(special, self.reader.pieces(part) if special is None else []) for part, special in self.reader.segments(t)] for t in texts]
        self.learn(p for segs in split for _, pieces in segs for p in pieces)
        return [[i for special, pieces in segs for i in ([special] if special is not None else self.ids_of(pieces))] for segs in split]

    def chunks(self, text: str) -> list[str] | None:
        """The text cut before blanks, which the chunks after the first lack; None where it has special strings."""
        if any(s in text for s in self.reader.special):
            return None
        if _UNSAFE.search(text):
            first, *rest = _SAFE_CUT.split(text)
            return [first, *(c[1:] for c in rest)]
        return text.split(" ")

    def split(self, chunk: str) -> list[str]:
        """Pieces of a blank and the chunk after it, which has no special string."""
        m = _PLAIN.fullmatch(chunk)
        if m:
            word = BYTE_NAMES[0x20] + (m[1] if chunk.isascii() else m[1].translate(self.reader.plain))
            return [word, m[2]] if m[2] else [word]
        return self.reader.pieces(" " + chunk)

    def digests(self, texts: list[str]) -> list[tuple[int, str, str]]:
        """(tokens, SHA-256 of the ids, SHA-256 of the decoded text) of each text."""
        known = self._chunks
        if len(known) >= MEMO_LIMIT:
            known.clear()
            self._changed.clear()
        cut = [self.chunks(t) or [None] for t in texts]
        all_chunks = set().union(*(c[1:] for c in cut))
        split = {c: self.split(c) for c in all_chunks if c not in known}
        self.learn(p for pieces in split.values() for p in pieces)
        of_piece = self._pieces
        for c, pieces in split.items():
            known[c] = of_piece[pieces[0]] if len(pieces) == 1 else ",".join([of_piece[p] for p in pieces])
            if not self._changed_pieces.isdisjoint(pieces):
                self._changed[c] = b"".join(map(self.bytes_of.__getitem__, self.ids_of(pieces)))
        here = {c: known[c] for c in all_chunks}
        heads = self.encode_batch([t if c[0] is None else c[0] for t, c in zip(texts, cut, strict=True)])
        out = []
        for ids, (_, *rest) in zip(heads, cut, strict=True):
            text_ids = ",".join([*map(self._names.__getitem__, ids), *map(here.__getitem__, rest)])
            tail = [self._changed.get(c) or b" " + c.encode() for c in rest] if self._changed else [" ".join(["", *rest]).encode()]
            decoded = b"".join([*map(self.bytes_of.__getitem__, ids), *tail]).decode("utf-8", "replace").encode()
            out.append((text_ids.count(",") + 1 if text_ids else 0, sha256(text_ids.encode()).hexdigest(), sha256(decoded).hexdigest()))
        return out


def codec(path: str) -> TrieCodec:
    return resident(("codec", path), lambda: TrieCodec(path))


def _slices(texts, most: int = 64):
    for at in range(0, len(texts), most):
        yield texts[at : at + most]


def encode_documents(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, token_ids (array of int) and decoded text of every row."""

    def run(batches):
        c = codec(tokenizer)
        for b in batches:
            for at in range(0, len(b), 256):
                part = b.iloc[at : at + 256]
                ids = c.encode_batch(part["text"].tolist())
                yield pd.DataFrame({id_col: part[id_col].array, "token_ids": ids, "decoded": [c.decode(x) for x in ids]})

    narrow = docs.select(F.col(id_col).cast("long").alias(id_col), text_or_empty(text_col).alias("text"))
    return narrow.mapInPandas(run, f"{id_col} long, token_ids array<int>, decoded string")


def encode_digests(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_tokens and the digests of ids and decoded text; the id lists themselves stay inside the worker."""

    def run(batches):
        c = codec(tokenizer)
        for b in batches:
            rows = [r for part in _slices(b["text"].tolist(), 512) for r in c.digests(part)]
            yield pd.DataFrame({id_col: b[id_col].array, "n_tokens": [r[0] for r in rows], "ids_sha256": [r[1] for r in rows], "decoded_sha256": [r[2] for r in rows]})

    narrow = docs.select(F.col(id_col).cast("long").alias(id_col), text_or_empty(text_col).alias("text"))
    return narrow.mapInPandas(run, f"{id_col} long, n_tokens long, ids_sha256 string, decoded_sha256 string")
