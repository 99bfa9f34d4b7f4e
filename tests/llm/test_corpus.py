"""The corpus operators against brute force, exact round trips and held-out accuracy, with the odd cases of every table."""

import random
import re
import zlib
from collections import defaultdict
from hashlib import sha256

import numpy as np
import pytest
from pyspark.sql import functions as F

from motifjoin.llm import bpe_codec, language_id, media, mixing, near_dedup, quality_classifier, quality_rules, sharding, substring_dedup, token_counts
from motifjoin.llm.common import Workspace
from motifjoin.llm.corpus_queries import tokenizer_path
from motifjoin.llm.graph_links import components

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, size long, key string"


def table_rows():
    rng = random.Random(3)
    vocab = ["".join(rng.choice("abcdefgh") for _ in range(rng.randint(1, 6))) for _ in range(300)]
    text = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    base, passage = [text(120).split() for _ in range(4)], text(60)
    out = [(None, None), (1, None), (2, ""), (3, " \n\t "), (4, "one"), (5, "Éa b c d"), (6, "* | * |\n* | *\n* | *"), (7, text(9000)), (8, "x" * 70000), (9, "same words here")]
    k = 10
    for b in base:
        for edits in (0, 0, 1, 2, 4, 9, 20, 50):
            w = list(b)
            for _ in range(edits):
                w[rng.randrange(len(w))] = rng.choice(vocab) + "x"
            out.append((k, " ".join(w).upper() if k % 5 == 0 else " ".join(w)))
            k += 1
    for _ in range(30):
        out.append((k, f"{text(rng.randint(3, 80))}\n{passage if k % 3 else text(10)}\n{text(rng.randint(3, 40))}"))
        k += 1
    out += [out[20], (9, "same words here"), (9, "other words")]
    return [(i, t, rng.choice(["en", "fr", None]), rng.choice(["a", "b", "ß", None]), len(t or ""), True, 7, "q") for i, t in out]


@pytest.fixture(scope="module")
def rows():
    return table_rows()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(t):
    return WORD.findall(t or "")


# --- tokens -----------------------------------------------------------------------------------------------------------

ODD = ["<|endoftext|>", "<|startoftext|>", " ", "  ", "\n", "\t ", "\x1d", "é", "É", "é", "'s", "'LL", "12", "!?", "日本", "😀", "\xa0", "ß", "the", "aa", "\x85", "_", "ﬁ", "İ"]


def odd_texts(n):
    rng = random.Random(5)
    return ["".join(rng.choice(ODD) for _ in range(rng.randint(0, 20))) for _ in range(n)]


def test_prefix_counts_equal_the_library():
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    library, own = Tokenizer.from_file(path), token_counts.counter(path)
    count = lambda t: len(library.encode(t, add_special_tokens=False).ids)
    texts = odd_texts(1500)
    assert own.counts(texts) == [count(t) for t in texts]
    for t in texts[:60]:
        want = [count(t[:k]) for k in range(len(t) + 1)]
        assert own.prefix_counts(t) == want
        for budget in (0, 1, 3):
            assert want[own.longest_prefix(t, budget)] <= budget
    piece = "internationally"
    assert own.piece_prefix_counts(piece) == [count(piece[:k]) for k in range(len(piece) + 1)]


def test_longest_prefix_of_long_chunks():
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    library, own = Tokenizer.from_file(path), token_counts.counter(path)
    count = lambda t: len(library.encode(t, add_special_tokens=False).ids)
    rng = random.Random(8)
    plain = ["inter", "nation", "ally", "the", "con", "fu", "tion", "zz", "pre", "un", "ing", "ability"]
    odd = [*plain, "'", "'s", "'re", "e\u0301", "\u0301", "!?", "7", "日本", "。", "<|endoftext|>", "<|end", "Σ", "İ", "한", "\u1161", "😀"]
    for kinds in (plain, plain, plain, odd, odd, odd):
        t = "".join(rng.choice(kinds) for _ in range(120))
        want = [count(t[:k]) for k in range(len(t) + 1)]
        assert own.prefix_counts(t) == want
        for budget in range(want[-1] + 1):
            assert own.longest_prefix(t, budget) == max(k for k, n in enumerate(want) if n <= budget)


def test_count_tokens(docs, rows, empty):
    from tokenizers import Tokenizer

    path = tokenizer_path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    got = sorted((r["doc_id"] is not None, r["doc_id"] or 0, r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in token_counts.count_tokens(docs, path, 2048).collect())
    n = lambda t: len(library.encode(t or "", add_special_tokens=False).ids)
    assert got == sorted((i is not None, i or 0, len((t or "").encode()), n(t), n(t) > 2048) for i, t, *_ in rows)
    assert token_counts.count_tokens(empty, path, 2048).count() == 0


def test_codec_equals_the_library(docs, rows, empty):
    from tokenizers import Tokenizer

    path = tokenizer_path("byte_bpe_50k.json")
    library, own = Tokenizer.from_file(path), bpe_codec.codec(path)

    def want(t):
        ids = library.encode(t, add_special_tokens=False).ids
        return len(ids), sha256(",".join(map(str, ids)).encode()).hexdigest(), sha256(library.decode(ids, skip_special_tokens=False).encode()).hexdigest()

    texts = odd_texts(1500)
    assert own.digests(texts) == [want(t) for t in texts]
    assert [own.decode(i) for i in own.encode_batch(texts)] == texts
    got = sorted((r["n_tokens"], r["ids_sha256"], r["decoded_sha256"]) for r in bpe_codec.encode_digests(docs, path).collect())
    assert got == sorted(want(t or "") for _, t, *_ in rows)
    whole = bpe_codec.encode_documents(docs, path).where("doc_id = 5").first()
    assert whole["decoded"] == "Éa b c d" and len(whole["token_ids"]) == want("Éa b c d")[0]
    assert bpe_codec.encode_digests(empty, path).count() == 0


# --- language, rules, classifier --------------------------------------------------------------------------------------


def test_language_held_out_accuracy(spark, sf, docs, empty):
    real = spark.read.parquet(f"{sf}/documents.parquet")
    held = language_id.held_out("doc_id")
    model = language_id.train(real.where(~held))
    got = language_id.predict(real, model, carry=[F.col("lang"), held.alias("held_out")]).where("held_out")
    total, right = got.count(), got.where("lang = lang_pred").count()
    assert total and right >= 0.97 * total
    odd = {(r["doc_id"], r["lang_pred"] == "und") for r in language_id.predict(docs, model).where("doc_id in (1, 2, 3, 4, 6)").collect()}
    assert odd == {(1, True), (2, True), (3, True), (4, False), (6, True)}
    assert language_id.train(empty) == {}
    assert {r["lang_pred"] for r in language_id.predict(docs, {}).collect()} == {"und"}
    again = language_id.train(real.where(~held).repartition(7))
    assert again == model


def test_held_out_rule(spark):
    ids = [0, 1, 17, 123456789]
    got = [r[0] for r in spark.createDataFrame([(i,) for i in ids], "doc_id long").select(language_id.held_out("doc_id")).collect()]
    assert got == [zlib.crc32(str(i).encode()) % 4 == 2 for i in ids]


def rule_measures(t):
    w, lines = words(t), [x for x in (t or "").split("\n") if words(x)]
    seen = defaultdict(list)
    for k in range(len(w) - 7):
        seen[tuple(w[k : k + 8])].append(k)
    covered = {k + j for v in seen.values() if len(v) > 1 for k in v for j in range(8)}
    return len(w), sum(map(len, w)), sum((t or "").count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered)


def test_quality_measures(docs, rows, empty):
    got = sorted((r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) for r in quality_rules.judge(docs).collect())
    assert got == sorted(rule_measures(t) for _, t, *_ in rows)
    assert quality_rules.judge(empty).count() == 0


def test_sketches_merge(docs):
    m = quality_rules.measure(docs)
    one = {tuple(r) for r in quality_rules.sketch(m).collect()}
    two = quality_rules.sketch(m.where("n_words < 50")).unionByName(quality_rules.sketch(m.where("n_words >= 50")))
    merged = two.groupBy("lang", "source", "measure", "bucket").agg(F.sum("texts").alias("texts"))
    assert {tuple(r) for r in merged.collect()} == one


def test_quality_classifier(spark, sf, docs, empty):
    real, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    got = quality_classifier.classify(real, labels, F.col("source"), F.concat_ws("/", "source", "lang"))
    r = got.join(labels, "doc_id").agg(F.avg((F.col("kept") == (F.col("quality") == 1)).cast("double"))).first()[0]
    assert r >= 0.9 and got.count() == real.count()
    assert quality_classifier.classify(docs, labels.where("false"), F.col("source"), F.col("lang")).count() == docs.count()
    assert quality_classifier.classify(empty, labels, F.col("source"), F.col("lang")).count() == 0


def test_shape_does_not_change_with_length():
    share = lambda t: quality_classifier.shape(t, t.split())[8]
    assert share("a b c x x x x x") == 5 / 8
    assert share(" ".join(["buy", "now"] * 999)) == share(" ".join(["buy", "now"] * 5000)) == 0.5


def test_sparse_sites_shrink_to_the_mean(spark):
    rows = [("big", "big/a", 0.9)] * 200 + [("low", "low/a", 0.1)] * 200 + [("new", "new/a", 1.0)]
    s = {r["path"]: r for r in quality_classifier.posteriors(spark.createDataFrame([(i, *r) for i, r in enumerate(rows)], "id long, host string, path string, p_text double")).collect()}
    mean = s["new/a"]["mean"]
    assert abs(s["big/a"]["p_site"] - 0.9) < 0.02 and mean < s["new/a"]["p_site"] < 1.0


# --- duplicates -------------------------------------------------------------------------------------------------------


def brute_components(rows):
    low = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    sets = []
    for i, t, *_ in rows:
        w = words(low(t))
        sets.append((i, frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()))
    root = list(range(len(sets)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= 85 * len(x | y) or sets[a][0] == sets[b][0] and x == y:
                root[max(find(a), find(b))] = min(find(a), find(b))
    least = {}
    for k, (i, _) in enumerate(sets):
        least.setdefault(find(k), []).append(-1 if i is None else i)
    return sorted((-1 if i is None else i, len(s), min(least[find(k)])) for k, (i, s) in enumerate(sets))


def test_near_duplicates(docs, rows, empty):
    got = near_dedup.near_duplicates(docs).collect()
    plain = lambda x: -1 if x is None else x
    assert sorted((plain(r["doc_id"]), r["n_shingles"], plain(r["component_id"])) for r in got) == brute_components(rows)
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got if r["doc_id"] is not None)
    assert near_dedup.near_duplicates(empty).count() == 0


def test_pipeline_drops_pairs_between_the_two_thresholds(spark):
    import corpus_pipeline

    rows = []
    for pair in range(20):
        w = [f"w{pair}x{k}" for k in range(204)]
        other = [x + "y" if k in (30, 70, 110, 150) else x for k, x in enumerate(w)]  # 180 of 220 shingles in common
        rows += [(2 * pair, " ".join(w)), (2 * pair + 1, " ".join(other))]
    docs = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    assert near_dedup.near_duplicates(docs).where("kept").count() == 40
    assert sorted(r["doc_id"] for r in corpus_pipeline.near(spark, docs, "").collect()) == list(range(0, 40, 2))


def test_components_of_a_chain(spark):
    links = spark.range(1, 40).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    got = {r["node"]: r["root"] for r in components(links, "a", "b").collect()}
    assert got == dict.fromkeys(range(1, 41), 1)


def brute_strip(rows):
    first, out = set(), []
    for i, t in sorted({(i if i is not None else -1, t) for i, t, *_ in rows}, key=lambda r: (r[0], r[1] or "")):
        w, gone = words(t), set()
        for k in range(len(w) - 19):
            win = tuple(w[k : k + 20])
            if win in first:
                gone |= set(range(k, k + 20))
            first.add(win)
        out.append((i, len(w), len(gone), sha256(" ".join(x for k, x in enumerate(w) if k not in gone).encode()).hexdigest()))
    return sorted(set(out))


def test_repeated_passages(docs, rows, empty):
    got = substring_dedup.remove_repeats(docs).collect()
    assert len(got) == len(rows)
    assert sorted({(-1 if r["doc_id"] is None else r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in got}) == brute_strip(rows)
    assert substring_dedup.remove_repeats(empty).count() == 0


def test_cover_meets_every_shift():
    p, c = substring_dedup.PERIOD, substring_dedup.COVER
    assert {(a - b) % p for a in c for b in c} == set(range(p))


# --- shards, mixes, media ---------------------------------------------------------------------------------------------


def test_shards(docs, rows, empty):
    got = sharding.shard(docs, 5).collect()
    assert len(got) == len(rows)
    slots = defaultdict(list)
    for r in got:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(x) == list(range(len(x))) for x in slots.values()) and set(slots) <= set(range(5))
    want = sorted((len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for _, t, *_ in rows)
    assert sorted((r["size"], r["text_crc32"]) for r in got) == want
    assert sharding.shard(empty, 5).count() == 0


def test_shards_are_even_though_a_group_holds_a_third(spark):
    df = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "copy of one text").otherwise(F.concat(F.lit("text "), "id")).alias("text"))
    sizes = [r["b"] for r in sharding.shard(df, 10).groupBy("shard").agg(F.sum("size").alias("b")).collect()]
    assert len(sizes) == 10 and max(sizes) <= 1.03 * min(sizes)


def test_targets():
    assert mixing.targets([100, 100, 100], [3, 1, 2]) == pytest.approx([200, 250 / 3, 500 / 3])
    got = mixing.targets([10, 1000, 50, 7], [3, 1, 2, 3])
    assert sum(got) == pytest.approx(1.5 * 1067) and all(g <= 2 * s for g, s in zip(got, [10, 1000, 50, 7], strict=True))


def test_knapsack_is_exact():
    rng = random.Random(1)
    for _ in range(40):
        lengths = rng.sample(range(1, 30), 4)
        counts = [rng.randint(0, 3) for _ in lengths]
        goal = rng.randint(0, 90)
        sums = {0}
        for n, c in zip(lengths, counts, strict=True):
            sums = {s + k * n for s in sums for k in range(c + 1)}
        take = mixing.reach(lengths, counts, goal)
        assert all(0 <= t <= c for t, c in zip(take, counts, strict=True))
        assert sum(t * n for t, n in zip(take, lengths, strict=True)) == max(s for s in sums if s <= goal)


def test_documents_beyond_the_table_are_used():
    total = lambda lengths, take: sum(n * t for n, t in zip(lengths, take, strict=True))
    assert mixing.choose([1_000_000, 1_000_001], [1, 1], 1_000_000) == [1, 0]
    assert mixing.choose([300_000, 500_000, 700_000], [1, 2, 1], 1_000_000) in ([1, 0, 1], [0, 2, 0])
    rng = random.Random(6)
    for n in (4, 10, 25):
        lengths = rng.sample(range(262_145, 900_000), n)
        counts, goal = [1] * n, 2_500_000
        sums = {0}
        for x in lengths:
            sums |= {s + x for s in sums if s + x <= goal}
        take = mixing.choose(lengths, counts, goal)
        assert all(0 <= t <= 1 for t in take)
        assert total(lengths, take) == (max(sums) if goal < sum(lengths) else sum(lengths))
    # A table over the whole source would be too large; one more document of those that fit is taken.
    lengths = [10_000_000 + k for k in range(100)]
    assert total(lengths, mixing.choose(lengths, [1] * 100, 50_000_000)) > 40_000_000


def test_mix(docs, rows, empty):
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows)
    by = defaultdict(list)
    for r in got:
        assert r["taken"] <= 2 * r["size"]
        by[r["source"]].append(r)
    for rs in by.values():
        assert sum(r["size"] for r in rs) == rs[0]["source_size"]
        off = abs(sum(r["taken"] for r in rs) - rs[0]["target"])
        # One text of 9,000 words leaves a gap that no choice fills.
        assert off <= max(3, 0.02 * rs[0]["target"]) or off < max(r["size"] for r in rs)
    key = lambda r: (r["doc_id"] or -1, r["size"], r["taken"])
    assert sorted(map(key, got)) == sorted(map(key, mixing.mix(docs.repartition(5)).collect()))
    assert mixing.mix(empty).count() == 0


def test_images_round_trip(docs, rows, empty):
    read = media.from_png(media.to_png(docs), ["doc_id", "n_bytes"]).collect()
    want = sorted(media.payload((t or "").encode()) for _, t, *_ in rows)
    assert sorted(bytes(r["payload"]) for r in read) == want
    assert all(len(r["feature"]) == 16 for r in read)
    assert media.from_png(media.to_png(empty), ["doc_id"]).count() == 0


def test_all_row_filters_and_damage():
    rng = np.random.default_rng(2)
    pixels = rng.integers(0, 256, size=(25, 64), dtype=np.uint8)
    rows = np.zeros((25, 65), dtype=np.uint8)
    for y in range(25):
        kind = y % 5
        rows[y, 0] = kind
        for x in range(64):
            a, b = int(pixels[y, x - 1]) if x else 0, int(pixels[y - 1, x]) if y else 0
            c = int(pixels[y - 1, x - 1]) if x and y else 0
            p = a + b - c
            near = min((abs(p - a), 0, a), (abs(p - b), 1, b), (abs(p - c), 2, c))[2]
            rows[y, x + 1] = (int(pixels[y, x]) - [0, a, b, (a + b) // 2, near][kind]) & 255
    assert (media.unfilter(rows) == pixels).all()
    image = bytearray(media.encode_png(pixels.tobytes()))
    assert media.decode_png(bytes(image)) == pixels.tobytes()
    image[60] ^= 1
    with pytest.raises(ValueError):
        media.decode_png(bytes(image))


def test_pipeline_stages(spark, docs, rows, tmp_path):
    import corpus_pipeline

    real = spark.createDataFrame(rows, SCHEMA).select(*corpus_pipeline.COLUMNS).where("doc_id is not null").dropDuplicates(["doc_id"])
    d, counts = real, []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = f"{tmp_path}/{k}"
        stage(spark, d, str(tmp_path)).write.parquet(path)
        d = spark.read.parquet(path)
        counts.append(d.count())
        if k < 4:
            assert d.columns == corpus_pipeline.COLUMNS
    assert counts[0] < real.count() and counts[1] < counts[0] and counts[2] <= counts[1] and counts[3] == counts[4]


# --- the pipeline, row by row -----------------------------------------------------------------------------------------

PLAIN = "doc_id long, text string, lang string, source string, n_chars long"


def odd_documents():
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 7)))
    text = lambda n: " ".join(word() for _ in range(n))
    passage, base = text(30), text(60)
    near = " ".join([*base.split()[:-1], "changed"])
    out = [(1, f"{text(25)} {passage}"), (2, f"{passage} {text(20)}"), (2, f"{text(12)} {passage} {text(9)}"), (None, f"{text(8)} {passage}"), (None, text(40)), (None, None), (3, ""), (4, "12 34 !"), (5, base), (6, near), (5, near + " more"), (7, text(33)), (7, None)]
    out += [out[0], out[4], (8, base), (9, passage)]
    rows = [(i, t, rng.choice(["en", "fr", None]), rng.choice(["a", "b", None]), len(t or "")) for i, t in out]
    return [*rows, rows[1], rows[1], (*rows[11][:3], "zz", None)]


def brute_near(rows, per_cent):
    sets, groups = [], []
    for _, t, *_ in rows:
        w = words("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t))
        sets.append(frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset())
    for k, s in enumerate(sets):
        hits = [g for g in groups if any(s and sets[j] and 100 * len(s & sets[j]) >= per_cent * len(s | sets[j]) for j in g)]
        groups = [g for g in groups if g not in hits] + [sum(hits, [k])]
    return groups


def test_pipeline_against_brute_force(spark, tmp_path):
    """Null ids, ids of several texts, whole rows repeated, texts without words, extra columns: stage by stage."""
    import corpus_pipeline as cp

    rows = odd_documents()
    docs = spark.createDataFrame([(*r, True, "x") for r in rows], PLAIN + ", key boolean, carry string").repartition(3)
    stored = lambda df, name: (df.write.parquet(f"{tmp_path}/{name}"), spark.read.parquet(f"{tmp_path}/{name}"))[1]
    plain = lambda df: sorted(repr(tuple(r)) for r in df.collect())

    one = stored(cp.language(spark, docs, ""), "1")
    assert one.columns == cp.COLUMNS
    want = [r for r in rows if any(c.isalpha() for c in r[1] or "")]
    given = sorted(repr((i, t, s, n)) for i, t, _, s, n in want)
    assert sorted(repr((r["doc_id"], r["text"], r["source"], r["n_chars"])) for r in one.collect()) == given
    assert one.where("lang is null").count() == 0

    two = stored(cp.near(spark, one, ""), "2")
    assert two.columns == cp.COLUMNS
    before = [tuple(r) for r in one.collect()]
    groups = brute_near(before, cp.NEAR_PER_CENT)
    got = [tuple(r) for r in two.collect()]
    least = lambda x: (x is not None, x or 0)
    assert len(got) == len(groups)
    for g in groups:
        members = [before[k] for k in g]
        here = [r for r in got if r in members]
        assert len(here) == 1 and least(here[0][0]) == min(least(m[0]) for m in members)

    # Without the second stage, as passages repeat more then.
    three = stored(cp.passages(spark, one, ""), "3")
    assert three.columns == cp.COLUMNS
    first, cleaned = set(), {}
    signed = lambda i: -(1 << 63) if i is None else i
    keys = {r["text"]: r["key"] for r in one.selectExpr("text", "xxhash64(text) as key").collect()}
    for i, t in sorted({(signed(r[0]), r[1]) for r in before}, key=lambda d: (d[0], keys[d[1]])):
        w, gone = words(t), set()
        for k in range(len(w) - 19):
            win = tuple(w[k : k + 20])
            if win in first:
                gone |= set(range(k, k + 20))
            first.add(win)
        cleaned[i, t] = " ".join(x for k, x in enumerate(w) if k not in gone) if gone else t
    want = []
    for i, t, lang, source, n in before:
        kept = cleaned[signed(i), t]
        if kept:
            want.append(repr((i, kept, lang, source, n if kept == t else len(kept))))
    assert plain(three) == sorted(want)

    four = stored(cp.mixture(spark, one, ""), "4")
    assert four.columns == cp.COLUMNS
    times = defaultdict(int)
    for r in mixing.mix(one).collect():
        times[r["doc_id"], r["source"], r["size"]] += r["times"]
    mixed = defaultdict(int)
    for r in four.collect():
        assert tuple(r) in before
        mixed[r["doc_id"], r["source"], len(words(r["text"]))] += 1
    assert mixed == {k: n for k, n in times.items() if n}

    five = cp.tokens(spark, four, "")
    assert five.count() == four.count()


def test_pipeline_on_an_empty_table(spark, tmp_path):
    import corpus_pipeline as cp

    d = spark.createDataFrame([], PLAIN)
    for k, (_, stage) in enumerate(cp.STAGES):
        stage(spark, d, "").write.parquet(f"{tmp_path}/{k}")
        d = spark.read.parquet(f"{tmp_path}/{k}")
        assert d.count() == 0 and (k == 4 or d.columns == cp.COLUMNS)


def test_letters_of_all_planes(spark):
    df = spark.createDataFrame([(1, "\U00030000\U00030001 \U00030000"), (2, "жё;"), (3, "1 ; 2"), (4, "ж" * 3)], "doc_id long, text string")
    model = language_id.train(spark.createDataFrame([("\U00030000\U00030001 \U00030000", "aa"), ("ж;ж", "bb"), ("жжж", "cc")], "text string, lang string"))
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.predict(df, model).collect()}
    assert got[1][0] == "aa" and got[1][1] > 0.999 and got[3] == ("und", 0.0) and got[4][0] == "cc" and got[4][1] > 0.999


def test_language_vectors_against_a_plain_version():
    rng = random.Random(4)
    sp = language_id.TrigramSpace()
    alphabet = "abcdeéßжё中文字\U00030000 .;1" + "".join(chr(0x4E00 + k) for k in range(300))
    vector = lambda c: np.random.default_rng([language_id.SEED, ord(c) if c.isalpha() else 0]).integers(0, 2, size=512, dtype=np.int8).astype(int) * 2 - 1
    texts = ["".join(rng.choice(alphabet[:20] if k % 2 else alphabet) for _ in range(rng.randint(0, 400))) for k in range(12)]
    got, size = sp.bundles(texts)
    for t, v, n in zip(texts, got, size, strict=True):
        line = " " + re.sub(r"[\W\d_]+", " ", t.lower()).strip() + " "
        want, total = np.zeros(512, dtype=int), 0
        for k in range(len(line) - 2):
            if line[k + 1] != " ":
                want += np.roll(vector(line[k]), 0) * np.roll(vector(line[k + 1]), 1) * np.roll(vector(line[k + 2]), 2)
                total += 1
        assert n == total and (np.rint(v).astype(int) == want).all()


def form_letters(n):
    """Letters of 150 words that differ in four fields; similarity of two about 0.6, field values used more than once."""
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(7))
    frame = [word() for _ in range(150)]
    pool = [word() for _ in range(n)]
    out = []
    for k in range(n):
        w = list(frame)
        for at in (20, 55, 90, 125):
            w[at : at + 3] = [rng.choice(pool) for _ in range(3)]
        out.append((k, " ".join(w)))
    return out


def test_form_letters_make_no_square_of_pairs(spark):
    found = []
    for n in (150, 300):
        docs = spark.createDataFrame(form_letters(n), "doc_id long, text string")
        whole = docs.selectExpr("doc_id as node", "doc_id as id", "xxhash64(text) as key")
        full = near_dedup.full_sets(whole, docs, "doc_id", "text")
        ws = Workspace(spark)
        parity = near_dedup.sketch(docs, "doc_id", "text", 8).selectExpr("id as node", "p0", "p1")
        found.append(near_dedup.rare_pairs(whole.selectExpr("node", "node as root"), full, parity, 85, ws).count())
        assert near_dedup.near_duplicates(docs).where("kept").count() == n
    assert found[0] <= 4 * 150 and found[1] <= 4 * 300


# --- brute force for what SQL does not say ----------------------------------------------------------------------------


def test_targets_of_any_number_of_sources(spark):
    rng = random.Random(2)
    for n in (0, 1, 7, 60):
        sizes = [rng.choice([0, 3, 50, 1000, 20_000]) for _ in range(n)]
        names = sorted(f"s{k}é" if k % 3 else f"S{k}" for k in range(n))
        rows = list(zip(names[: max(0, n - 1)] + [None] * min(n, 1), sizes, strict=True))
        df = spark.createDataFrame(rows, "source string, n long").repartition(3)
        got = {r["source"]: (r["source_size"], r["target"]) for r in mixing.source_targets(df, (3, 1, 2), 1.5, 2).collect()}
        want = mixing.targets(sizes, [(3, 1, 2)[k % 3] for k in range(n)])
        assert len(got) == n
        for (name, size), t in zip(rows, want, strict=True):
            assert got[name][0] == size and got[name][1] == pytest.approx(t)


def test_placing_against_a_plain_version():
    rng = np.random.default_rng(3)
    for n, shards in ((1, 3), (40, 4), (300, 7)):
        sizes = rng.integers(1, 1000, size=(n, 3)).astype(float)
        sizes[0] *= 50
        share = sizes / sizes.sum(axis=0) * shards
        left, want = [[1.0] * 3 for _ in range(shards)], [None] * n
        for k in sorted(range(n), key=lambda k: (-share[k][0], -share[k].sum(), k)):
            room = [s for s in range(shards) if left[s][0] >= share[k][0]]
            best = max(room, key=lambda s: (round(sum(a * b for a, b in zip(left[s], share[k], strict=True)), 12), -s)) if room else max(range(shards), key=lambda s: (left[s][0], -s))
            want[k] = best
            left[best] = [a - b for a, b in zip(left[best], share[k], strict=True)]
        assert sharding.place(sizes, shards).tolist() == want


def test_media_query_columns(spark, tmp_path, rows):
    import struct

    from motifjoin.llm import corpus_queries

    spark.createDataFrame(rows, SCHEMA).write.parquet(f"{tmp_path}/documents.parquet")
    got = corpus_queries.op7_media(spark, str(tmp_path)).collect()
    want = []
    for i, t, *_ in rows:
        raw = (t or "").encode()
        data = raw + bytes(-len(raw) % 64 if raw else 64)
        want.append((i, len(raw), len(data), sha256(data).hexdigest(), zlib.crc32(data[-64:])))
    key = lambda r: (r[0] is not None, r[0] or 0, *r[1:])
    assert sorted([(r["doc_id"], r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) for r in got], key=key) == sorted(want, key=key)
    images = {sha256(media.encode_png(media.payload((t or "").encode()))).hexdigest(): t for _, t, *_ in rows}
    assert {r["media_sha256"] for r in got} == set(images)
    for r in got[:40]:
        image = media.encode_png(media.payload((images[r["media_sha256"]] or "").encode()))
        assert len(image) == r["media_bytes"] and image[:8] == b"\x89PNG\r\n\x1a\n" and struct.unpack(">II", image[16:24])[0] == 64
        # The cosine transform term by term.
        pixels = np.frombuffer(media.decode_png(image), dtype=np.uint8).reshape(-1, 64).astype(float)
        n = len(pixels)
        grid = np.array([[pixels[(y * n // 32) : max((y + 1) * n // 32, y * n // 32 + 1), 2 * x : 2 * x + 2].mean() for x in range(32)] for y in range(32)])
        terms = [[sum(grid[y, x] * np.cos(np.pi * u * (2 * y + 1) / 64) * np.cos(np.pi * v * (2 * x + 1) / 64) for y in range(32) for x in range(32)) for v in range(8)] for u in range(8)]
        flat = np.round(np.array(terms).ravel(), 6)
        bits = "".join("1" if x > np.median(flat[1:]) else "0" for x in flat)
        # A term that rounds to the median may fall on either side.
        assert sum(a != b for a, b in zip(bits, f"{int(r['feature'], 16):064b}", strict=True)) <= 1


def test_posteriors_against_plain_sums(spark):
    rng = random.Random(8)
    rows = []
    for k in range(400):
        h = rng.choice(["a", "b", "c", None])
        rows.append((k, h, f"{h}/{rng.randint(0, 5)}" if rng.random() < 0.95 else None, min(1.0, max(0.0, rng.gauss(0.2 if h == "a" else 0.7, 0.15)))))
    got = {(r["host"], r["path"]): r for r in quality_classifier.posteriors(spark.createDataFrame(rows, "id long, host string, path string, p_text double")).collect()}
    hosts, paths = defaultdict(list), defaultdict(list)
    for _, h, p, x in rows:
        hosts[h].append(x)
        paths[h, p].append(x)
    m = sum(r[3] for r in rows) / len(rows)
    bounded = lambda top, bottom: max(1.0, min(1e4, (top / bottom if bottom else 1e4) - 1))
    k_host = bounded(m * (1 - m), sum(len(v) * (sum(v) / len(v) - m) ** 2 for v in hosts.values()) / len(rows))
    post = {h: (sum(v) + k_host * m) / (len(v) + k_host) for h, v in hosts.items()}
    k_path = bounded(sum(len(v) * post[h] * (1 - post[h]) for (h, _), v in paths.items()), sum(len(v) * (sum(v) / len(v) - post[h]) ** 2 for (h, _), v in paths.items()))
    assert set(got) == set(paths)
    for (h, p), v in paths.items():
        assert got[h, p]["p_host"] == pytest.approx(post[h]) and got[h, p]["p_site"] == pytest.approx((sum(v) + k_path * post[h]) / (len(v) + k_path))


def test_classifier_on_labels_it_has_not_seen(spark, sf):
    real, labels = (spark.read.parquet(f"{sf[:-5]}0.01/{t}.parquet") for t in ("documents", "labels"))
    seen = labels.where("crc32(cast(doc_id as string)) % 3 <> 0")
    got = quality_classifier.classify(real, seen, F.col("source"), F.concat_ws("/", "source", "lang")).join(labels.where("crc32(cast(doc_id as string)) % 3 = 0"), "doc_id")
    r = got.agg(F.avg((F.col("kept") == (F.col("quality") == 1)).cast("double")).alias("right"), F.avg(F.col("quality").cast("double")).alias("base")).first()
    assert r["right"] >= max(0.92, r["base"])


def test_hosts_and_paths_of_urls(spark):
    df = spark.createDataFrame([("https://A.Example.org/en/7?x=1",), ("http://b.net",), ("no url",)], "url string")
    assert [tuple(r) for r in df.select(*quality_classifier.site_of(F.col("url"))).collect()] == [("a.example.org", "/en"), ("b.net", ""), ("", "")]


def test_fences_follow_the_group(spark):
    """A source whose texts often have symbols is allowed more of them; a small group gets the wider one's fences."""
    rows = [("en", "clean", 0)] * 300 + [("en", "code", v) for v in range(0, 300)] + [("en", "tiny", 900)]
    m = spark.createDataFrame([(*r, False) for r in rows], "lang string, source string, v long, base_failed boolean")
    m = m.withColumns({c: F.col("v") for c in quality_rules.SLACK})
    hi = {r["source"]: r["hi_m_symbols"] for r in quality_rules.fences(quality_rules.sketch(m)).collect()}
    assert hi["clean"] < hi["code"] and abs(hi["tiny"] - 900) > 100


def test_rare_pairs_miss_no_link(spark):
    """Sets of a few to 1,500 numbers in clouds around and below the threshold, some in one component already."""
    rng = random.Random(21)
    sets = []
    for size in (3, 12, 60, 300, 1500):
        base = rng.sample(range(1 << 60), size)
        for _ in range(12):
            lost = int(size * rng.choice([0, 0.02, 0.05, 0.08, 0.12, 0.2]))
            sets.append(sorted(rng.sample(base, size - lost) + rng.sample(range(1 << 60), rng.choice([0, lost, lost // 2]))))
    roots = [k if rng.random() < 0.8 else k // 12 * 12 for k in range(len(sets))]
    for per_cent in (80, 85):
        ws = Workspace(spark)
        whole = spark.createDataFrame([(k, s) for k, s in enumerate(sets)], "node long, s array<long>")
        nodes = spark.createDataFrame(list(enumerate(roots)), "node long, root long")
        got = {tuple(r) for r in near_dedup.rare_pairs(nodes, whole, whole.selectExpr("node", "0L as p0", "0L as p1"), per_cent, ws).collect()}
        want = set()
        for a in range(len(sets)):
            for b in range(a + 1, len(sets)):
                common = len(set(sets[a]) & set(sets[b]))
                if roots[a] != roots[b] and 100 * common >= per_cent * (len(sets[a]) + len(sets[b]) - common):
                    want.add((a, b))
        assert want and want <= got and len(got) <= 3 * len(want)
