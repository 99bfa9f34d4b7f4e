"""Removal of passages that occurred before, found by difference-cover anchors.

A window is 20 consecutive words; a word goes if it lies in a window whose words also start earlier (in a document with a
smaller id, or before in the same one).  Only 8-word stretches that start at the places 0, 1, 3 and 9 modulo 13 are hashed at first: for
any two places in equal windows some shift below 13 brings both onto such a place, so equal windows share an aligned
anchor.  Places near an anchor that occurs twice are extended to whole windows, and the earliest place of each window is
the one that stays.

Anchors only propose places, for which 64 bits do.  Whole windows are told apart by 128 bits, made of 128-bit hashes of
their words: among 10^13 different windows two would be taken for equal with a chance of about 10^-12.

Tasks settle among themselves what repeats within their batch and send on one place per hash, packed by slices of the
hash space; so a passage, or a whole text, that a third of the rows share costs one entry per batch, not one per row.
Texts are dealt by id twice, to be extended and to be stripped; what is found about them travels packed.

Null texts have no words; texts under 20 words lose none.  Rows with equal id and equal text are one document and get
equal results; rows with equal id and different text are documents ordered by a hash of their text.  Null ids sort first.
Empty tables give empty results.  Texts of any length are taken whole.  Columns of the input other than id, text and those
carried are not looked at, so that their names may clash with any of ours.
"""

from __future__ import annotations

import struct
import zlib
from hashlib import sha256

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import PART_ROWS, Workspace, text_key
from .hashing import mix, wide_windows, windows, word_hashes

WINDOW = 20
#: A perfect difference cover; ANCHOR words fit behind any shift below PERIOD within a window.
PERIOD, COVER = 13, (0, 1, 3, 9)
ANCHOR = WINDOW - PERIOD + 1
#: Bytes of text to one slice of the hash space at most; there are as many slices as shuffle partitions at least.
SLICE_BYTES = 12_000_000
#: Texts whose entries a task holds at once.
BATCH_ROWS = 2_500
NO_ID = -(1 << 63)
_IN_COVER = np.isin(np.arange(PERIOD), COVER)
#: A place with the hash of what starts there; ``g`` is the second half of a window's hash.
_PLACE = [("id", "<i8"), ("key", "<i8"), ("at", "<i4")]
_ENTRY, _WIDE = np.dtype([("h", "<u8"), *_PLACE]), np.dtype([("h", "<u8"), ("g", "<u8"), *_PLACE])


def _words(text: str | None) -> list[bytes]:
    return (text or "").encode("utf-8", "replace").split()


def _rows(docs: DataFrame, id_col: str, text_col: str, *more: Column) -> DataFrame:
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), text_key(text_col).alias("key"), F.col(text_col).cast("string").alias("text"), *more)


def _spans(at: np.ndarray) -> bytes:
    """Sorted places as packed [first, last + 1) pairs."""
    if not len(at):
        return b""
    cut = np.flatnonzero(np.diff(at) > 1)
    return np.stack([at[np.r_[0, cut + 1]], at[np.r_[cut, len(at) - 1]] + 1], axis=1).astype("<i4").tobytes()


def _places(spans: bytes | None) -> np.ndarray:
    pairs = np.frombuffer(spans or b"", dtype="<i4").reshape(-1, 2)
    return np.concatenate([np.arange(a, b) for a, b in pairs]) if len(pairs) else np.zeros(0, dtype=np.int64)


def _hash_columns(e: np.ndarray) -> list[str]:
    return [c for c in ("h", "g") if c in e.dtype.names]


def _sorted(e: np.ndarray) -> np.ndarray:
    """Entries by hash and then place; entries of repeated rows fall together."""
    e = e[np.lexsort([e[c] for c in ("at", "key", "id", *_hash_columns(e)[::-1])])]
    return e[np.r_[True, e[1:] != e[:-1]]] if len(e) else e


def _firsts(e: np.ndarray) -> np.ndarray:
    """Which sorted entries are the earliest of their hash."""
    if not len(e):
        return np.zeros(0, dtype=bool)
    return np.r_[True, np.logical_or.reduce([e[c][1:] != e[c][:-1] for c in _hash_columns(e)])]


def _pack(e: np.ndarray, hashes: bool = True) -> bytes:
    """Entries in the order of their documents, by column: ids, keys and places nearly vanish, hashes stay as they are."""
    meta = zlib.compress(b"".join(e[c].tobytes() for c, _ in _PLACE), 1)
    return struct.pack("<II", len(e), len(meta)) + meta + (b"".join(e[c].tobytes() for c in _hash_columns(e)) if hashes else b"")


def _unpack(bodies, kind: np.dtype, hashes: bool = True) -> np.ndarray:
    """The entries of all ``bodies``, in one array; packed without hashes, they get 0 for them."""
    sizes = [struct.unpack_from("<II", x) for x in bodies]
    e = np.zeros(sum(n for n, _ in sizes), dtype=kind)
    lo = 0
    for x, (n, size) in zip(bodies, sizes, strict=True):
        meta, own = zlib.decompress(x[8 : 8 + size]), e[lo : lo + n]
        own["id"], own["key"] = np.frombuffer(meta, "<i8", n), np.frombuffer(meta, "<i8", n, 8 * n)
        own["at"] = np.frombuffer(meta, "<i4", n, 16 * n)
        for k, c in enumerate(_hash_columns(e) if hashes else ()):
            own[c] = np.frombuffer(x, "<u8", n, 8 + size + 8 * n * k)
        lo += n
    return e


def _by_document(found: np.ndarray):
    found = found[np.lexsort((found["at"], found["key"], found["id"]))]
    if len(found):
        edges = np.r_[0, np.flatnonzero((np.diff(found["id"]) != 0) | (np.diff(found["key"]) != 0)) + 1, len(found)]
        for lo, hi in zip(edges, edges[1:], strict=False):
            yield int(found["id"][lo]), int(found["key"][lo]), _spans(np.unique(found["at"][lo:hi]))


def _entries(b: pd.DataFrame, places_of, kind: np.dtype) -> np.ndarray:
    out = []
    for row in b.itertuples(index=False):
        at, *hashes = places_of(row, _words(row.text))
        if len(at):
            e = np.empty(len(at), dtype=kind)
            e["id"], e["key"], e["at"] = row.id, row.key, at
            for c, h in zip(_hash_columns(e), hashes, strict=True):
                e[c] = h
            out.append(e)
    return _sorted(np.concatenate(out)) if out else np.zeros(0, dtype=kind)


def _split(e: np.ndarray, part: np.ndarray):
    """(part, its entries in the order of their documents)."""
    turn = np.lexsort((e["at"], e["key"], e["id"], part))
    e, part = e[turn], part[turn]
    edges = [*np.flatnonzero(np.r_[True, part[1:] != part[:-1]]).tolist(), len(e)] if len(e) else []
    for lo, hi in zip(edges, edges[1:], strict=False):
        yield int(part[lo]), e[lo:hi]


def _by_part(found: np.ndarray, parts: int) -> list[tuple[int, bytes]]:
    """Entries, without their hashes, packed by the part their document falls into."""
    part = (mix(found["id"].view(np.uint64) ^ found["key"].view(np.uint64)) % np.uint64(parts)).astype(np.int64)
    return [(p, _pack(x, hashes=False)) for p, x in _split(found, part)]


def _exchange(rows: DataFrame, places_of, kind: np.dtype, slices: int, keep_first: bool, label: str, ws: Workspace) -> DataFrame:
    """(id, key, spans): the places of hashes that occur more than once, with ``keep_first`` without each hash's earliest."""

    def repeated(e: np.ndarray, first: np.ndarray) -> np.ndarray:
        again = np.zeros(len(e), dtype=bool)
        again[:-1] = ~first[1:]
        return e[~first] if keep_first else e[~first | again]

    def local(batches):
        for whole in batches:
            for at in range(0, len(whole), BATCH_ROWS):
                e = _entries(whole.iloc[at : at + BATCH_ROWS], places_of, kind)
                first = _firsts(e)
                # Of each hash the earliest place goes out by hash (kind 1); the others are settled here (kind 0).
                sent = e[first]
                packed = [(1, p, _pack(x)) for p, x in _split(sent, (sent["h"] % np.uint64(slices)).astype(np.int64))]
                settled = [(0, *x) for x in _by_part(repeated(e, first), slices)]
                yield pd.DataFrame(packed + settled, columns=["kind", "part", "body"])

    def remote(g: pd.DataFrame) -> pd.DataFrame:
        e = _sorted(_unpack(g["body"], kind))
        return pd.DataFrame(_by_part(repeated(e, _firsts(e)), slices), columns=["part", "body"])

    def gathered(g: pd.DataFrame) -> pd.DataFrame:
        """Spans by document of all that slices and batches found for one part of the documents."""
        return pd.DataFrame(list(_by_document(_unpack(g["body"], _ENTRY, hashes=False))), columns=["id", "key", "spans"])

    packed = ws.settle(rows.mapInPandas(local, "kind int, part long, body binary"), label, let_go=True)
    far = packed.where("kind = 1").select("part", "body").groupBy("part").applyInPandas(remote, "part long, body binary")
    near = packed.where("kind = 0").select("part", "body")
    return near.unionByName(far).groupBy("part").applyInPandas(gathered, "id long, key long, spans binary")


def repeated_windows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, key, spans): the starts of windows that occurred before; documents without any are absent."""
    spark = docs.sparkSession
    ws, packed = Workspace(spark), Workspace(spark)
    rows = _rows(docs, id_col, text_col)
    total = docs.agg(F.sum(F.octet_length(F.col(text_col).cast("string"))).alias("n")).first()["n"] or 0
    slices = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1 + total // SLICE_BYTES)

    def anchors(row, words):
        if len(words) < WINDOW:
            return (), ()
        h = windows(word_hashes(words), ANCHOR)
        at = np.flatnonzero(_IN_COVER[np.arange(len(h)) % PERIOD])
        return at, h[at]

    def extended(row, words):
        h, g = wide_windows(words, WINDOW)
        edge = np.zeros(len(h) + 1, dtype=np.int64)
        a = _places(row.spans)
        np.add.at(edge, np.clip(a - (WINDOW - ANCHOR), 0, len(h)), 1)
        np.add.at(edge, np.clip(a + 1, 0, len(h)), -1)
        at = np.flatnonzero(np.cumsum(edge[:-1]) > 0)
        return at, h[at], g[at]

    # What an exchange has packed is deleted before the next one packs as much.
    candidates = ws.settle(_exchange(rows, anchors, _ENTRY, slices, False, "anchors", packed), "candidates", let_go=True)
    packed.release()
    before = packed.settle(_exchange(rows.join(candidates, ["id", "key"]), extended, _WIDE, slices, True, "windows", packed), "before", let_go=True)
    packed.paths.pop()  # this one is the caller's
    packed.release()
    ws.release()
    return before


def strip_text(words: list[bytes], starts: np.ndarray) -> list[bytes]:
    """The words that no window at ``starts`` covers."""
    edge = np.zeros(len(words) + 1, dtype=np.int64)
    np.add.at(edge, starts, 1)
    np.add.at(edge, np.minimum(starts + WINDOW, len(words)), -1)
    return [w for w, over in zip(words, np.cumsum(edge[:-1]).tolist(), strict=True) if not over]


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None, with_text: bool = False) -> DataFrame:
    """id, n_words, n_removed and kept_sha256 of every row; ``carry`` adds columns of the input in a struct of that name, and
    ``with_text`` the text: as it was where nothing goes, else the kept words joined by blanks."""
    before = repeated_windows(docs, id_col, text_col)
    carried = F.struct(*carry) if carry else F.lit(True)
    rows = _rows(docs, id_col, text_col, carried.alias("carry")).join(before, ["id", "key"], "left")
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema if f.name == "carry"]

    def run(batches):
        for b in (whole.slice(at, PART_ROWS) for whole in batches for at in range(0, whole.num_rows, PART_ROWS)):
            found = []
            for text, spans in zip(b.column("text").to_pylist(), b.column("spans").to_pylist(), strict=True):
                words = _words(text)
                kept = strip_text(words, _places(spans)) if spans else words
                joined = b" ".join(kept)
                changed = len(kept) < len(words)
                found.append((len(words), len(words) - len(kept), sha256(joined).hexdigest(), (joined.decode() if changed else text) if with_text else None))
            n, gone, sha, texts = zip(*found, strict=True)
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("carry"), pa.array(n, pa.int64()), pa.array(gone, pa.int64()), pa.array(sha, pa.string()), pa.array(texts, pa.string())], ["id", "carry", "n_words", "n_removed", "kept_sha256", "kept_text"])

    done = rows.select("id", "text", "spans", "carry").mapInArrow(run, f"id long, {fields[0]}, n_words long, n_removed long, kept_sha256 string, kept_text string")
    return done.select(F.nullif(F.col("id"), F.lit(NO_ID)).alias(id_col), "n_words", "n_removed", "kept_sha256", *(["carry"] if carry else []), *(["kept_text"] if with_text else []))
