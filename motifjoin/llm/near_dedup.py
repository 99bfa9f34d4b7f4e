"""Near-duplicate documents by MinHash with tensored banding, links confirmed on full shingle sets.

Two small collections of band hashes are computed for each set; the keys of the tables are all pairs of one band from each,
so 64 tables cost 32 minhashes.  How many bands there are, and how far sketches of linked sets may be apart, follows from the
threshold (``tuning``): 8 bands and 26 parities at 0.85, 10 bands and 31 parities at 0.8.  Texts with equal sets are folded
first, and keys are made only of bands that several sets have.

Within a table key the member that shares most keys with others and a few drawn by hash become heads, and all others are
compared with them; keys whose members then lie in different components get other heads and another round.  What is still
in different components is compared by rare shingles: two linked sets share one of the rarest of each, so only those are joined (``rare_pairs``);
how many they are follows from the set's size and the threshold, and shingles that one component has to itself do not
count.  Work thus follows the members of keys and the rare shingles in common, not the square of a key's members.
Comparisons start with the set sizes and a 128-bit sketch of minhash parities; what passes is
confirmed on the full sets of 64-bit shingle hashes.

Two sets at the threshold miss all keys with a chance below 8 in 100,000, and the sketch loses them with a chance below 1
in a million; for closer pairs both vanish.

Null texts and texts without words have no shingles and are linked with nothing.  Texts of any length are taken whole.
Repeated rows have equal sets, hence one component.  Rows with equal id and different text are documents of their own whose
component may still have that id.  Null ids are one id that sorts first and come out as null.  Empty tables give empty
results.  Columns other than id and text are not looked at, so that their names may clash with any of ours.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Workspace, settle, text_key
from .graph_links import components
from .hashing import mix, windows, word_hashes

SHINGLE, PER_CENT = 5, 85
#: Minhashes in a band, minhashes whose parity the sketch keeps.
BAND_ROWS, SKETCH = 2, 128
#: Chances that a pair at the threshold shares no key, and that its sketches are too far apart.
MISSED, LOST = 8e-5, 1e-6
#: Rounds of comparing members with heads, heads drawn in each, heads a member meets, and rare shingles that are at hand when
#: two sets are compared: they decide how much is confirmed, never the result.
STAR_ROUNDS, HEADS, NEAREST, PREVIEW = 2, 3, 8, 64
NO_ID = -(1 << 63)
SEED = 5

_rng = np.random.default_rng(SEED)
_XOR = _rng.integers(0, 1 << 64, size=(SKETCH, 1), dtype=np.uint64)
_MUL = _rng.integers(0, 1 << 64, size=(SKETCH, 1), dtype=np.uint64) | np.uint64(1)


def shingles(text: str | None) -> np.ndarray:
    """Sorted distinct hashes of the 5-word shingles; fewer words count as one shingle."""
    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return np.zeros(0, dtype=np.uint64)
    return np.unique(windows(word_hashes(words), min(SHINGLE, len(words))))


def tuning(per_cent: int) -> tuple[int, int]:
    """Bands in each of the two collections, and parities by which the sketches of linked sets may differ."""
    alike = per_cent / 100
    n_bands = 1
    while 1 - (1 - (1 - alike**BAND_ROWS) ** n_bands) ** 2 > MISSED and 2 * (n_bands + 1) * BAND_ROWS <= SKETCH:
        n_bands += 1
    # Unequal minhashes differ in parity half the time.
    apart, p = SKETCH, (1 - alike) / 2
    beyond = 0.0
    while apart and (beyond := beyond + math.comb(SKETCH, apart) * p**apart * (1 - p) ** (SKETCH - apart)) <= LOST:
        apart -= 1
    return n_bands, apart


def minhashes(s: np.ndarray) -> np.ndarray:
    low = np.full(SKETCH, np.iinfo(np.uint64).max, dtype=np.uint64)
    for at in range(0, len(s), 4096):
        low = np.minimum(low, ((s[None, at : at + 4096] ^ _XOR) * _MUL).min(axis=1))
    return mix(low)


def bands(m: np.ndarray, n_bands: int) -> tuple[np.ndarray, np.ndarray]:
    """The two collections of band hashes."""
    rows = m[: 2 * n_bands * BAND_ROWS].reshape(2 * n_bands, BAND_ROWS)
    out = np.arange(2 * n_bands, dtype=np.uint64)
    for k in range(BAND_ROWS):
        out = mix(out + rows[:, k])
    return out[:n_bands].view(np.int64), out[n_bands:].view(np.int64)


def _texts(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("id"), text_key(text_col).alias("key"), F.col(text_col).cast("string").alias("text"))


def sketch(docs: DataFrame, id_col: str, text_col: str, n_bands: int) -> DataFrame:
    def run(batches):
        for b in batches:
            rows = []
            for t in b["text"]:
                s = shingles(t)
                if len(s):
                    m = minhashes(s)
                    left, right = bands(m, n_bands)
                    p = np.packbits((m & np.uint64(1)).astype(np.uint8)).view(np.int64)
                    rows.append((len(s), xxhash.xxh3_128_digest(s.tobytes()), left, right, int(p[0]), int(p[1])))
                else:
                    rows.append((0, None, None, None, 0, 0))
            out = pd.DataFrame(rows, columns=["n_shingles", "digest", "left", "right", "p0", "p1"])
            out.insert(0, "id", b["id"].array)
            out.insert(1, "key", b["key"].array)
            yield out

    return _texts(docs, id_col, text_col).mapInPandas(run, "id long, key long, n_shingles long, digest binary, left array<long>, right array<long>, p0 long, p1 long")


def shared_keys(folded: DataFrame, ws: Workspace) -> DataFrame:
    """(key, node, members) for keys with two members or more: the tensor product of the bands that several sets have."""
    each = folded.select("node", F.posexplode(F.concat("left", "right")).alias("place", "band"), F.size("left").alias("half"))
    common = each.groupBy("band").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("band")
    mine = each.join(common, "band").groupBy("node").agg(F.collect_list(F.when(F.col("place") < F.col("half"), F.col("band"))).alias("l"), F.collect_list(F.when(F.col("place") >= F.col("half"), F.col("band"))).alias("r"))
    product = F.flatten(F.transform("l", lambda a: F.transform("r", lambda b: F.xxhash64(a, b))))
    keys = ws.settle(mine.select("node", F.explode(product).alias("key")), "table-keys")
    return ws.settle(keys.join(keys.groupBy("key").agg(F.count(F.lit(1)).alias("members")).where("members > 1"), "key"), "shared-keys", let_go=True)


def star_pairs(shared: DataFrame, seeds: list[int]) -> DataFrame:
    """(a, b), a < b: the members of keys with heads.  A key's heads are the member with most company over all its keys, the
    centre of a cluster rather than its rim, and one drawn by hash for each seed; a member meets those ``NEAREST`` of
    its keys' heads with which it shares most keys."""
    company = shared.groupBy("node").agg(F.sum("members").alias("company"))
    drawn = [F.min(F.struct(F.xxhash64("node", F.lit(k)).alias("h"), "node"))["node"] for k in seeds]
    heads = shared.join(company, "node").groupBy("key").agg(F.array_distinct(F.array((-F.max(F.struct("company", (-F.col("node")).alias("minus")))["minus"]), *drawn)).alias("heads"))
    met = shared.join(heads, "key").select("node", F.explode("heads").alias("head")).where("node <> head").groupBy("node", "head").agg(F.count(F.lit(1)).alias("keys"))
    nearest = met.groupBy("node").agg(F.slice(F.sort_array(F.collect_list(F.struct("keys", "head")), False), 1, NEAREST).alias("x")).select("node", F.explode("x.head").alias("head"))
    return nearest.select(F.least("node", "head").alias("a"), F.greatest("node", "head").alias("b")).distinct()


def close(pairs: DataFrame, folded: DataFrame, per_cent: int) -> DataFrame:
    """The pairs whose sizes and sketches are close: all linked ones but with negligible chance."""
    side = lambda x: folded.select(F.col("node").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("p0").alias(f"p{x}"), F.col("p1").alias(f"q{x}"))
    apart = F.bit_count(F.col("pa").bitwiseXOR(F.col("pb"))) + F.bit_count(F.col("qa").bitwiseXOR(F.col("qb")))
    sizes = 100 * F.least("na", "nb") >= per_cent * F.greatest("na", "nb")
    return pairs.join(side("a"), "a").join(side("b"), "b").where(sizes & (apart <= tuning(per_cent)[1])).select("a", "b")


def full_sets(nodes: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """node and its whole set, for (node, id, key)."""

    def run(batches):
        for b in batches:
            yield pd.DataFrame({"node": b["node"].array, "s": [shingles(t).view(np.int64) for t in b["text"]]})

    found = _texts(docs, id_col, text_col).join(nodes, ["id", "key"]).select("node", "text")
    return found.mapInPandas(run, "node long, s array<long>").dropDuplicates(["node"])


def confirm(pairs: DataFrame, sets: DataFrame, per_cent: int) -> DataFrame:
    """The pairs (a, b) whose full sets are similar enough."""
    both = pairs.join(sets.select(F.col("node").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("node").alias("b"), F.col("s").alias("sb")), "b")
    common = F.size(F.array_intersect("sa", "sb"))
    return both.where(100 * common >= per_cent * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def unsettled(shared: DataFrame, roots: DataFrame) -> DataFrame:
    """The rows of keys whose members lie in different components, with the members' ``root``."""
    labelled = shared.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    mixed = labelled.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 < r1").select("key")
    return labelled.join(mixed, "key", "left_semi")


def _ranked(each: DataFrame, attributes: list[str]) -> DataFrame:
    """From rows of ``attributes`` and a shingle ``h``: the node's shingles that several components have, rare ones first, as
    numbers with the shingle's count above the upper bits of its hash (two shingles may share one, which only lets pairs pass)."""
    # Partial sums come first, so that a shingle of all sets is no hot key.
    spread = each.groupBy("h").agg(F.count(F.lit(1)).alias("c"), F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 < r1")
    spread = spread.select("h", F.expr("shiftleft(least(c, 4194303L), 40) | shiftrightunsigned(h, 24)").alias("rank"))
    return each.join(spread, "h").groupBy(*attributes).agg(F.sort_array(F.collect_list(F.struct("rank", "h"))).alias("l"))


def rare_pairs(open_nodes: DataFrame, sets: DataFrame, folded: DataFrame, per_cent: int, ws: Workspace) -> DataFrame:
    """Pairs (a, b) of different components among the open nodes that may be linked; for all others it is proven that not, but
    for the negligible chance of the sketch.

    With p per cent a set of n shingles and one of m >= n that are linked share p (n + m) / (100 + p) at least: of the
    smaller 2 p n / (100 + p), of the larger p m / 100.  Shingles of a single component cannot be shared with another one, so
    a set that has too few others has no link; without it, others may have too few, which is tried once more.  With all shingles
    in one order, those first and then rare ones, linked sets share one among the first n - 2 p n / (100 + p) + 1 of the
    smaller that is also among the first m - p m / 100 + 1 of the larger.  A pair so found passes if the first ``PREVIEW``
    shingles of either do not show already that too many are missing from the other.
    """
    attributes = ["node", "root", "n"]
    mine = sets.join(open_nodes, "node").select("node", "root", F.size("s").cast("long").alias("n"), F.explode("s").alias("h"))
    for label in ("may-link", "may-still-link"):
        able = ws.settle(_ranked(mine, attributes).where(100 * F.size("l") >= per_cent * F.col("n")), label, let_go=True)
        mine = able.select(*attributes, F.explode("l.h").alias("h"))
    ranked = able.join(folded.select("node", "p0", "p1"), "node").withColumns({"k": F.size("l"), "l": F.col("l.rank")})
    alone = F.col("n") - F.col("k")
    as_larger = F.expr(f"n - (({per_cent} * n + 99) div 100) + 1") - alone
    as_smaller = F.expr(f"n - (({2 * per_cent} * n + {99 + per_cent}) div {100 + per_cent}) + 1") - alone
    cut = lambda size: F.slice("l", F.lit(1), F.greatest(size, F.lit(0)).cast("int"))
    # Up to which rank the preview is complete: all of it if there is no more.
    upto = F.when(F.col("k") > PREVIEW, F.get("l", F.lit(PREVIEW - 1))).otherwise(F.lit((1 << 63) - 1))
    prefix = ws.settle(ranked.select(*attributes, "p0", "p1", "k", cut(as_larger).alias("wide"), cut(as_smaller).alias("slim"), F.slice("l", 1, PREVIEW).alias("seen"), upto.alias("upto")), "rare-shingles")
    columns = [c for c in prefix.columns if c not in ("wide", "slim")]
    x = prefix.select(*(F.col(c).alias(f"x_{c}") for c in columns), F.explode("slim").alias("rank"))
    y = prefix.select(*(F.col(c).alias(f"y_{c}") for c in columns), F.explode("wide").alias("rank"))
    fits = F.expr("x_root <> y_root and (x_n < y_n or x_n = y_n and x_node < y_node)") & F.expr(f"100 * x_n >= {per_cent} * y_n")
    near = F.expr(f"bit_count(x_p0 ^ y_p0) + bit_count(x_p1 ^ y_p1) <= {tuning(per_cent)[1]}")
    missing = lambda a, b: f"size(array_except(filter({a}_seen, e -> e <= {b}_upto), {b}_seen))"
    enough = F.expr(f"{100 + per_cent} * least(x_k - {missing('x', 'y')}, y_k - {missing('y', 'x')}) >= {per_cent} * (x_n + y_n)")
    # Most pairs share several of these shingles and come out at the first; pairs whose first lies beyond the preview, at all.
    first = F.expr("coalesce(get(array_intersect(x_seen, y_seen), 0) = rank, true)")
    return x.join(y, "rank").where(fits & near & first & enough).select(F.least("x_node", "y_node").alias("a"), F.greatest("x_node", "y_node").alias("b")).distinct()


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", per_cent: int = PER_CENT, with_key: bool = False) -> DataFrame:
    """id, n_shingles, component_id and kept of every row; sets are linked from a similarity of ``per_cent`` per cent on.

    ``with_key`` adds the text's key, and ``leads``, true for the rows of one document of each component: that with the
    smallest id and, among those, key.  Rows without words lead.
    """
    ws = Workspace(docs.sparkSession)
    sets = ws.settle(sketch(docs, id_col, text_col, tuning(per_cent)[0]), "minhash")
    alike = sets.where("n_shingles > 0").groupBy("digest").agg(F.min(F.struct("id", "key")).alias("rep"), *(F.first(c).alias(c) for c in ("n_shingles", "left", "right", "p0", "p1")))
    # Nodes are numbered as the table is written; whoever reads it finds the same numbers.
    folded = ws.settle(alike.withColumn("node", F.monotonically_increasing_id()), "distinct-sets", let_go=True)
    shared = shared_keys(folded, ws)
    members = shared.select("node").distinct().join(folded.select("node", "rep.*"), "node")
    whole = ws.settle(full_sets(members, docs, id_col, text_col), "shingle-sets", let_go=True)
    links, tried, rows = None, None, shared
    for k in range(STAR_ROUNDS):
        # Later rounds look only at keys whose members lie in different components.
        stars = close(star_pairs(rows, [HEADS * k + j for j in range(HEADS)]), folded, per_cent)
        stars = ws.settle(stars if tried is None else stars.join(tried, ["a", "b"], "left_anti"), "star-pairs")
        tried = stars if tried is None else tried.unionByName(stars)
        found = ws.settle(confirm(stars, whole, per_cent), "links")
        links = found if links is None else links.unionByName(found)
        roots = ws.settle(components(links, "a", "b", ws=ws), "components")
        rows = ws.settle(unsettled(shared, roots), "open-keys", let_go=True)
    # What the stars have not settled.
    open_nodes = ws.settle(rows.select("node", "root").distinct(), "open-nodes")
    others = ws.settle(rare_pairs(open_nodes, whole, folded, per_cent, ws).join(tried, ["a", "b"], "left_anti"), "other-pairs")
    if not others.isEmpty():
        more = ws.settle(confirm(others, whole, per_cent), "more-links")
        roots = ws.settle(components(links.unionByName(more), "a", "b", ws=ws), "components")
    placed = folded.select("digest", "node", "rep").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = placed.groupBy("root").agg(F.min("rep").alias("least"))
    final = placed.join(least, "root").select("digest", "least")
    own = F.struct("id", "key")
    joined = sets.select("id", "key", "n_shingles", "digest").join(final, "digest", "left").withColumn("least", F.coalesce("least", own))
    real = lambda c: F.nullif(F.col(c), F.lit(NO_ID))
    more_columns = ["key", (own == F.col("least")).alias("leads")] if with_key else []
    out = settle(joined.select(real("id").alias(id_col), "n_shingles", real("least.id").alias("component_id"), (F.col("id") == F.col("least.id")).alias("kept"), *more_columns), "near-duplicates")
    ws.release()
    return out
