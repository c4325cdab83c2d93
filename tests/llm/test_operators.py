"""Training-data operators against brute force on small planted tables: nulls, empty and long texts, ties, repeated rows, empty tables, extra columns."""

import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from dpset.llm import chat, decontam, jaccard, lines, mixing, quality, substring, suffix, toxicity, vafile
from dpset.llm.common import blocks, table

DOC = "doc_id long, text string"


def planted(seed=5, letters=9, n=60):
    """Texts that share runs of words, with periodic and repeated ones, a null, an empty one and exact copies."""
    rng = random.Random(seed)
    base = [str(rng.randrange(letters)) for _ in range(400)]
    rows = []
    for k in range(n):
        a = rng.randrange(300)
        mid = base[a : a + rng.randrange(30, 150)]
        if k % 5 == 0:
            mid = ["x"] * rng.randrange(40, 120)
        if k % 7 == 0:
            mid = ["p", "q"] * rng.randrange(20, 60)
        if k % 11 == 0:
            mid = mid + ["z"] + mid
        ends = [[str(rng.randrange(letters)) for _ in range(rng.randrange(30))] for _ in (0, 1)]
        rows.append((k, " ".join(ends[0] + mid + ends[1]) + (" \n é " if k % 3 else "")))
    return rows + [(200, None), (201, ""), (202, rows[3][1]), (203, rows[3][1])]


def test_substring_dedup_equals_brute_force(spark):
    rows = planted()
    first = {}
    for d, t in rows:
        w = (t or "").encode().split()
        for i in range(len(w) - 49):
            first.setdefault(tuple(w[i : i + 50]), d)
    want = []
    for d, t in rows:
        w, gone = (t or "").encode().split(), set()
        for i in range(len(w) - 49):
            if first[tuple(w[i : i + 50])] < d:
                gone.update(range(i, i + 50))
        want.append((d, len(w), len(gone), b" ".join(x for i, x in enumerate(w) if i not in gone).decode()))
    docs = spark.createDataFrame(rows, DOC).withColumn("symbol", F.lit("clash"))
    assert sorted(map(tuple, substring.remove_repeats(spark, docs).collect())) == sorted(want)


def test_equal_windows_see_equal_tokens():
    for letters in (1, 2, 3, 40):
        for block in blocks([(t or "").encode() for _, t in planted(3, letters)]):
            words, _, _, first = block.words()
            at, _, name, _, low, high = substring.seen_tokens(words, first)
            seen = {}
            for i, a, b in zip(at.tolist(), low.tolist(), high.tolist(), strict=True):
                assert seen.setdefault(words[i : i + 50].tobytes(), name[a:b].tobytes()) == name[a:b].tobytes()


def test_substring_dedup_with_repeated_ids_and_long_texts(spark):
    rng = random.Random(1)
    words = [" ".join(str(rng.randrange(50)) for _ in range(60)) for _ in range(3)]
    rows = [(1, words[0]), (2, words[0]), (2, words[1]), (None, words[0]), (3, words[1] + " " + words[2]), (3, None), (4, words[2])]
    got = sorted(((r["doc_id"] or 0, r["n_words"], r["n_removed"]) for r in substring.remove_repeats(spark, spark.createDataFrame(rows, DOC)).collect()))
    assert got == [(0, 60, 0), (1, 60, 0), (2, 60, 0), (2, 60, 60), (3, 0, 0), (3, 120, 60), (4, 60, 60)]
    long = [str(rng.randrange(100_000)) for _ in range(400_000)]
    rows = [(5, " ".join(long)), (6, " ".join(long[1000:2000])), (7, " ".join(["new"] * 3 + long[200_000:399_000]))]
    got = {r["doc_id"]: r["n_removed"] for r in substring.remove_repeats(spark, spark.createDataFrame(rows, DOC)).collect()}
    assert got == {5: 0, 6: 1000, 7: 199_000}


@pytest.mark.parametrize("hot", [2048, 3])
def test_suffix_dedup_equals_brute_force(spark, hot):
    rows, first, want = planted(7), {}, []
    for d, t in rows:
        b = (t or "").encode()
        for i in range(len(b) - 99):
            first.setdefault(b[i : i + 100], (d, i))
    for d, t in rows:
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 99):
            if first[b[i : i + 100]] < (d, i):
                gone[i : i + 100] = b"\1" * 100
        spans = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        want.append((d, len(b), sum(gone), spans, bytes(x for i, x in enumerate(b) if not gone[i])))
    got = suffix.remove_repeats(spark, spark.createDataFrame(rows, DOC), hot).collect()
    assert sorted((*r[:4], bytes(r[4])) for r in got) == sorted(want)


def brute_components(rows):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set())
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            k = len(a & sets[j])
            if k and 100 * k >= 75 * (len(a) + len(sets[j]) - k):
                parent[root(i)] = root(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        least[root(i)] = min(least.get(root(i), d), d)
    return sorted((d, len(sets[i]), least[root(i)]) for i, (d, _) in enumerate(rows))


def near_copies():
    rng = random.Random(5)
    bases = [[str(rng.randrange(2000)) for _ in range(rng.randrange(3, 150))] for _ in range(8)]
    texts = []
    for b in bases:
        for _ in range(rng.choice([1, 3, 20])):
            d = list(b)
            for _ in range(rng.randrange(4)):
                d[rng.randrange(len(d))] = str(rng.randrange(2000))
            texts.append(" ".join(d[: len(d) * 9 // 10] if rng.random() < 0.3 else d))
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    k = len(rows)
    return rows + [(k, None), (k + 1, ""), (k + 2, "a b"), (k + 3, "A b"), (k + 4, rows[3][1])]


@pytest.mark.parametrize("chunk", [1 << 18, 300])
def test_jaccard_components_equal_brute_force(spark, chunk):
    rows = near_copies()
    assert sorted(map(tuple, jaccard.components(spark, spark.createDataFrame(rows, DOC), chunk).collect())) == brute_components(rows)


def test_contraction_of_a_chain_and_a_star(spark):
    edges = [(i, i + 1) for i in range(20)] + [(100, 100 + i) for i in range(1, 30)]
    got = {r["node"]: r["root"] for r in jaccard.contracted(spark, spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(got[i] == 0 for i in range(1, 21)) and all(got[100 + i] == 100 for i in range(1, 30))


def test_toxicity_on_held_out_rows(spark):
    docs, labels = table(spark, "/root/testdata/sf0.01", "documents"), table(spark, "/root/testdata/sf0.01", "labels")
    out = toxicity.toxicity_scores(spark, docs, labels).join(labels, "doc_id").where("held_out").toPandas()
    assert ((out["score"] >= 0.5) == (out["toxic"] == 1)).mean() > 0.93
    flipped = labels.withColumn("toxic", F.when(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, 1 - F.col("toxic")).otherwise(F.col("toxic")))
    again = toxicity.toxicity_scores(spark, docs, flipped).toPandas().sort_values("doc_id")
    first = toxicity.toxicity_scores(spark, docs, labels).toPandas().sort_values("doc_id")
    assert np.allclose(again["score"], first["score"])
    assert all(bool(h) == (zlib.crc32(str(d).encode()) % 5 == 0) for d, h in zip(first["doc_id"], first["held_out"], strict=True))


def test_isotonic_and_trees():
    x = np.linspace(0, 1, 400)[:, None]
    y = (x[:, 0] > 0.6).astype(float)
    margin = toxicity.boost(x, y).margin(x)
    assert ((margin > 0) == (y > 0)).mean() > 0.97  # 32 bins hold 12 or 13 rows each
    knots = toxicity.isotonic(np.array([3.0, 1.0, 2.0, 4.0]), np.array([1.0, 0.0, 1.0, 0.0]))
    assert (np.diff(knots[1]) >= 0).all()
    assert np.interp([3.0], *knots)[0] == pytest.approx(2 / 3)


def test_quality_on_held_out_rows(spark):
    docs, labels = table(spark, "/root/testdata/sf0.01", "documents"), table(spark, "/root/testdata/sf0.01", "labels")
    out = quality.quality_scores(spark, docs, labels).join(labels, "doc_id").where("held_out").toPandas()
    assert ((out["score"] >= 0.5) == (out["quality"] == 1)).mean() > 0.95


def test_scores_without_labels_or_documents(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "a b c")], DOC)
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    for f in (toxicity.toxicity_scores, quality.quality_scores):
        assert [r["score"] for r in f(spark, docs, none).collect()] == [0.0] * 3
        assert f(spark, docs.limit(0), none).count() == 0


def test_boilerplate_lines(spark):
    rows = [(i, f"own {i}\nfooter\n\nfooter", f"s{i % 12}") for i in range(40)] + [(90, None, None), (91, "", "s1"), (92, "footer", None), (93, "twice\ntwice", "s1")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("h1", F.lit(1))
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed_lines"]) for r in lines.remove_boilerplate(spark, docs).collect()}
    assert got[0] == ("own 0\nfooter\n\nfooter", 4, 0)
    assert got[5] == ("own 5\n", 4, 2)
    assert got[90] == (None, 0, 0) and got[91] == ("", 1, 0) and got[92] == ("", 1, 1) and got[93] == ("twice\ntwice", 2, 0)
    spread = {r["exact"]: r["spread"] for r in lines.boilerplate(spark, docs.select("doc_id", "text", F.col("source").alias("site")), 13).collect()}
    assert spread == {True: 13}


def test_chat_prefixes_and_masks(spark):
    rows = [(0, 0, "user", "hi"), (0, 1, "assistant", "yes"), (1, 0, "user", "hi"), (1, 1, "assistant", "no"), (1, 2, "user", None), (2, 0, None, "x"), (4, 0, "user", "a"), (5, 0, "user", "a")]
    out = {r["pair_id"]: r for r in chat.format_pairs(chat.neighbour_pairs(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert out[0]["n_common"] == 1 and out[0]["prompt"] == "<|im_start|>user\nhi<|im_end|>\n"
    span = out[0]["chosen_spans"][0]
    assert out[0]["chosen"][span["start"] : span["end"]] == "yes"
    span = out[0]["rejected_spans"][0]
    assert out[0]["rejected"][span["start"] : span["end"]] == "no"
    assert out[1]["rejected"] == "" and out[1]["n_common"] == 0 and "unknown" in out[1]["chosen"]
    assert out[2]["n_common"] == 1 and out[2]["chosen"] == out[2]["rejected"] == ""


def test_top_k_with_ties_nulls_and_other_lengths(spark):
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.normal(0, 0.3, 6)]) for i in range(300)]
    rows += [(300, None), (301, [1.0, None, 0.0, 0.0, 0.0, 0.0]), (302, [float("nan")] * 6), (350, [0.5, 0.5]), (400, rows[7][1]), (401, rows[7][1]), (None, rows[7][1])]
    got = [tuple(r) for r in vafile.top_k(spark, spark.createDataFrame(rows, "vec_id long, embedding array<float>"), F.col("vec_id") % 50 == 0).orderBy("query_id", "rank").collect()]
    vectors = {i: np.floor(256 * np.array(v, dtype=np.float32).astype(float)) for i, v in rows if i is not None and v and None not in v and np.isfinite(v).all()}
    want = []
    for q in sorted(i for i in vectors if i % 50 == 0):
        scored = sorted((-int(vectors[q] @ v), i) for i, v in vectors.items() if i != q and len(v) == len(vectors[q]))[:5]
        want += [(q, r, i, -s) for r, (s, i) in enumerate(scored, 1)]
    assert got == want


def test_top_k_of_extreme_and_empty_vectors(spark):
    rows = [(0, [1e8] * 6), (1, [-1e8] * 6), (2, [1e15, 1.0, 1.0, 1.0, 1.0, 1.0]), (3, [1e300] * 6), (4, [0.5] * 6), (50, []), (51, []), (52, [])]
    rows += [(100 + i, [0.25] * 6) for i in range(30)]
    got = [tuple(r) for r in vafile.top_k(spark, spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("x", F.lit(0)), F.col("vec_id") % 50 == 0).orderBy("query_id", "rank").collect()]
    whole = {i: [int(x) * 256 if abs(x) > 2**53 else int(np.floor(256 * x)) for x in v] for i, v in rows}
    want = []
    for q in sorted(i for i in whole if i % 50 == 0):
        scored = sorted((-sum(x * y for x, y in zip(whole[q], v, strict=True)), i) for i, v in whole.items() if i != q and len(v) == len(whole[q]))[:5]
        want += [(q, r, i, max(-(2**63), min(2**63 - 1, -s))) for r, (s, i) in enumerate(scored, 1)]
    assert got == want


def test_bounds_hold_the_scores():
    rng = np.random.default_rng(1)
    exact = np.floor(256 * rng.normal(0, 0.12, (2000, 32)))
    cells, low, width = vafile.approximation(exact)
    lower, upper = vafile.bounds(exact[:5], cells, low, width)
    true = exact[:5] @ exact.T
    assert (lower <= true).all() and (true <= upper).all()
    assert (upper - lower).mean() < 0.1 * (true.max() - true.min())


def test_mixing_targets_and_ties(spark):
    rng = random.Random(1)
    rows = [(i, " ".join(["w"] * rng.randrange(1, 60)), rng.choice(["a", "b", "c", None])) for i in range(400)] + [(900, None, "a"), (901, "", "d"), (5, "again again", "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").withColumn("size", F.lit("clash"))
    out = mixing.mix_sources(spark, docs).toPandas()
    assert (out["taken"] <= 2 * out["size"]).all() and len(out) == len(rows)
    for _, own in out.groupby(out["source"].fillna("-")):
        assert abs(own["taken"].sum() - own["target"].iloc[0]) <= 62
    assert out.groupby(out["source"].fillna("-"))["target"].first().sum() == pytest.approx(1.5 * out["size"].sum())
    again = mixing.mix_sources(spark, docs.repartition(5)).toPandas()
    key = ["doc_id", "size", "taken"]
    assert sorted(map(tuple, again[key].values)) == sorted(map(tuple, out[key].values))
    sizes = spark.createDataFrame([("a", 100), ("b", 1), (None, 0)], "source string, source_size long")
    assert {r["source"]: r["target"] for r in mixing.weigh(sizes).collect()} == {"a": 149.5, "b": 2.0, None: 0.0}


def test_nested_thresholds(spark):
    docs = mixing.sized(spark.createDataFrame([(i, "w " * (i % 7 + 1), "a") for i in range(300)], "doc_id long, text string, source string")).persist()
    cuts = [mixing.thresholds(docs, spark.createDataFrame([("a", float(b))], "source string, budget double")).first()["cut"] for b in (50, 200, 600)]
    assert cuts == sorted(cuts)
    taken = docs.where(F.col("h") <= cuts[1]).agg(F.sum("size")).first()[0]
    assert abs(taken - 200) <= 7


def brute_contaminated(docs, items):
    def shingles(w):
        return [tuple(w[i : i + 5]) for i in range(len(w) - 4)] if len(w) >= 5 else [tuple(w)] if w else []

    out = set()
    for d, t in docs:
        w = (t or "").lower().split()
        for item, text in items:
            b = (text or "").lower().split()
            want = shingles(b)
            for s in range(max(1, len(w) - len(b) + 1)):
                own = shingles(w[s : s + len(b)])
                common = sum(min(own.count(x), want.count(x)) for x in set(own))
                if own and want and common / (len(own) + len(want) - common) >= 0.75:
                    out.add((d, item))
    return out


def test_decontamination_equals_brute_force(spark):
    rng = random.Random(4)
    word = lambda: str(rng.randrange(300))
    items = [(i, " ".join(word() for _ in range(rng.choice([3, 15, 30, 45])))) for i in range(12)] + [(50, None), (51, "")]
    docs = []
    for k in range(60):
        w = [word() for _ in range(rng.randrange(60))]
        if k % 2:
            passage = items[k % 12][1].split()
            if k % 6 == 1 and len(passage) > 8:
                passage[rng.randrange(len(passage))] = "edited"
            w[len(w) // 2 : len(w) // 2] = passage
        docs.append((k, " ".join(w).upper() if k % 9 == 0 else " ".join(w)))
    docs += [(100, None), (101, ""), (102, items[1][1])]
    out = decontam.contaminated(spark, spark.createDataFrame(docs, DOC), spark.createDataFrame(items, "item_id long, text string"))
    assert {(r["doc_id"], r["item_id"]) for r in out.collect()} == brute_contaminated(docs, items)


def test_the_index_holds_all_within_the_radius(spark):
    rng = random.Random(2)
    rows = []
    for i in range(200):
        a = b = rng.getrandbits(63)
        for bit in rng.sample(range(63), decontam.RADIUS):
            b ^= 1 << bit
        rows.append((i, a, b))
    df = spark.createDataFrame(rows, "i long, print long, item_print long")
    items = df.select(F.col("i").alias("item_id"), F.lit(9).alias("n_words"), "item_print")
    found = decontam.near_windows(spark, df.select("i", F.lit(9).alias("n_words"), "print"), items).where("i = item_id")
    assert found.select("i").distinct().count() == found.count() == 200


def test_held_out_quality_labels_are_never_read(spark):
    docs, labels = table(spark, "/root/testdata/sf0.001", "documents"), table(spark, "/root/testdata/sf0.001", "labels")
    held = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1
    flipped = labels.withColumn("quality", F.when(held, 1 - F.col("quality")).otherwise(F.col("quality")))
    one, two = (quality.quality_scores(spark, docs, x).toPandas().sort_values("doc_id") for x in (labels, flipped))
    assert np.allclose(one["score"], two["score"])


def test_negative_conversation_ids_keep_both_sides(spark):
    rows = [(i, 0, "user", str(i)) for i in (-2, -1, 0, 1)]
    out = {r["pair_id"]: r for r in chat.format_pairs(chat.neighbour_pairs(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))).collect()}
    assert set(out) == {-1, 0} and "-2" in out[-1]["chosen"] and "-1" in out[-1]["rejected"] and "1" in out[0]["rejected"]


def test_empty_tables(spark):
    docs = spark.createDataFrame([], DOC)
    assert substring.remove_repeats(spark, docs).count() == suffix.remove_repeats(spark, docs).count() == jaccard.components(spark, docs).count() == 0
    with_source = spark.createDataFrame([], "doc_id long, text string, source string")
    assert mixing.mix_sources(spark, with_source).count() == lines.remove_boilerplate(spark, with_source).count() == 0
    assert vafile.top_k(spark, spark.createDataFrame([], "vec_id long, embedding array<float>"), F.col("vec_id") % 50 == 0).count() == 0
    assert decontam.contaminated(spark, docs, spark.createDataFrame([], "item_id long, text string")).count() == 0
    assert chat.format_pairs(chat.neighbour_pairs(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0


def test_null_ids_stay_whole(spark):
    text = " ".join(str(i) for i in range(80))
    docs = spark.createDataFrame([(None, text), (1, text), (2, text), (None, text)], DOC)
    assert sorted((r["doc_id"] or 0, r["n_removed"]) for r in substring.remove_repeats(spark, docs).collect()) == [(0, 0), (0, 0), (1, 0), (2, 80)]
    assert sorted((r["doc_id"] or 0, r["n_removed"]) for r in suffix.remove_repeats(spark, docs).collect()) == [(0, 0), (0, 0), (1, 0), (2, len(text))]


def test_query_digests(spark, sf):
    from dpset.llm import entries

    text = {r["doc_id"]: r["text"] for r in table(spark, sf, "documents").collect()}
    out = entries.op1_substring_dedup(spark, sf).collect()
    assert len(out) == len(text)
    for r in out:
        if not r["n_removed"]:
            assert r["kept_sha256"] == hashlib.sha256(b" ".join((text[r["doc_id"]] or "").encode().split())).hexdigest()
