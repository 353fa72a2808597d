"""The operators' queries as a whole against brute force, and hot keys, odd ids and clashing names."""

import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from signfold.llm import common, minhash_dedup, ring_sharding
from signfold.llm import queries as Q
from signfold.llm.components import components
from signfold.llm.compress_quality import Fit, fit_quality, keep_good, quality_scores
from signfold.llm.embedding_dedup import RangeJoin, best_pivots, near_embeddings
from signfold.llm.line_quality import clean_documents
from signfold.llm.minhash_dedup import SketchParams, near_duplicates
from signfold.llm.mixing import mix_plan, mixed
from signfold.llm.piece_sampling import Lattices, Pieces, Sampling, sample_texts, sampled_pieces
from signfold.llm.ring_sharding import Ring, sharded
from signfold.llm.warc import Archive, with_revisits

BPE, PIECES = Q.tokenizer_path("byte_bpe_50k.json"), Q.tokenizer_path("piece_bpe_32k.model")
TOGETHER = "one two three four five six seven eight nine ten eleven twelve"


def table(spark, small, name):
    return spark.read.parquet(f"{small}/{name}.parquet")


def test_crowded_pairs_allow_for_hashes_that_fall_together(spark):
    search = minhash_dedup._Search.__new__(minhash_dedup._Search)
    search.p = minhash_dedup.SketchParams()
    alike = [k << 31 for k in range(20)]
    search.sets = spark.createDataFrame([(1, alike), (2, alike), (3, list(range(100, 120)))], "rep long, shingles array<long>")
    crowds = spark.createDataFrame([(7, k, k, 3, 60, (0, 1, 1)) for k in (1, 2, 3)], "bucket long, rep long, component long, members long, shingles long, top struct<degree: long, rep: long, component: long>")
    assert {(r["a"], r["b"]) for r in search.crowded_pairs(crowds).collect()} == {(1, 2)}


def test_ring_keeps_rows_without_bytes(spark):
    docs = spark.createDataFrame([(k, [0, None, 5][k % 3] if k % 2 else 0) for k in range(300)], "doc_id long, n long")
    got = ring_sharding.sharded(docs, law="bytes", size=F.col("n"))
    assert sorted(r["doc_id"] for r in got.collect()) == list(range(300))


# ---- the registered queries ----


def roots(ids, pairs):
    up = {i: i for i in ids}

    def top(i):
        while up[i] != i:
            i = up[i]
        return i

    for a, b in pairs:
        x, y = top(int(a)), top(int(b))
        up[max(x, y)] = min(x, y)
    return {i: top(i) for i in ids}


def test_op1_query_equals_all_pairs(spark, small):
    rows = table(spark, small, "embeddings").collect()
    ids = [r["vec_id"] for r in rows]
    x = np.array([r["embedding"] for r in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    label = np.array([r["label"] for r in rows])
    linked = (x @ x.T >= 0.93) & (label[:, None] == label[None, :])
    np.fill_diagonal(linked, False)
    root = roots(ids, [(ids[a], ids[b]) for a, b in zip(*np.nonzero(linked), strict=True)])
    want = {i: (int(n), root[i], root[i] == i) for i, n in zip(ids, linked.sum(axis=1), strict=True)}
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in Q.op1_pivot_range_join(spark, small).collect()}
    assert got == want


def test_op3_query_samples_segmentations(spark, small):
    """Ids of each sample decode to the text, samples of a text differ, and reruns agree."""
    texts = {r["doc_id"]: r["text"] or "" for r in table(spark, small, "documents").collect()}
    rows = Q.op3_gumbel_pieces(spark, small).collect()
    t = Lattices(Pieces(PIECES), 6_000_000)
    of = dict(zip(texts, sample_texts(list(texts.values()), list(texts), t, Sampling(k=2)), strict=True))
    want = {(i, s): (len(ids), zlib.crc32(ids.astype("<u4").tobytes())) for i, samples in of.items() for s, (ids, _) in enumerate(samples)}
    assert {(r["doc_id"], r["sample"]): (r["n_pieces"], r["ids_crc32"]) for r in rows} == want
    assert all(t.pieces.decode(ids) == texts[i] for i, samples in of.items() for ids, _ in samples)
    assert all(len({tuple(ids.tolist()) for ids, _ in samples}) == len(samples) for samples in of.values())
    assert all(r["round_trip"] and 0 <= r["inclusion"] <= 1 for r in rows)  # of a long text it may be less than any double


def test_op5_query_scores_every_document(spark):
    d = "/root/testdata/sf0.01"
    known = {r["doc_id"]: r["quality"] for r in table(spark, d, "labels").collect()}
    rows = {r["doc_id"]: r for r in Q.op5_compression_quality(spark, d).collect()}
    assert rows.keys() == {r["doc_id"] for r in table(spark, d, "documents").select("doc_id").collect()}
    for i, r in rows.items():
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.7)
    held = [i for i in known if rows[i]["held_out"]]
    assert sum(rows[i]["predicted"] == known[i] for i in held) / len(held) > 0.93
    better = sum((rows[a]["score"] > rows[b]["score"]) + 0.5 * (rows[a]["score"] == rows[b]["score"]) for a in held if known[a] == 1 for b in held if known[b] == 0)
    assert better / (sum(known[i] == 1 for i in held) * sum(known[i] == 0 for i in held)) > 0.97


def test_op7_query_equals_the_library(spark, small):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(BPE)
    want = {}
    for r in table(spark, small, "documents").collect():
        n = len(t.encode(r["text"] or "", add_special_tokens=False).ids)
        want[r["doc_id"]] = (len((r["text"] or "").encode()), n, n > 1024)
    got = {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in Q.op7_whole_token_counts(spark, small).collect()}
    assert got == want


def test_op10_query_obeys_its_law(spark, small):
    rows = Q.op10_ring_sharding(spark, small).collect()
    want = {r["doc_id"]: (len((r["text"] or "").encode()) + 8, zlib.crc32((r["text"] or "").encode())) for r in table(spark, small, "documents").collect()}
    assert {r["doc_id"]: (r["size"], r["text_crc32"]) for r in rows} == want
    counts = Counter(r["shard"] for r in rows)
    assert set(counts) <= set(range(24)) and max(counts.values()) - min(counts.values()) <= 1
    for shard in counts:
        assert sorted(r["slot"] for r in rows if r["shard"] == shard) == list(range(counts[shard]))
    assert {(r["law"], r["grown_shard"]) for r in rows} == {("rows", None)}


# ---- hot keys ----


def test_salted_joins_equal_plain_ones(spark):
    rows = spark.range(4000).select(F.when(F.col("id") < 2500, 7).otherwise(F.col("id") % 50).alias("key"), "id")
    side = spark.createDataFrame([(k, f"v{k}") for k in range(0, 50, 2)] + [(7, "seven")], "key long, v string")
    hot = common.hot_keys(rows.groupBy("key").agg(F.count("*").alias("n")).select("key", "n"), 4000)
    assert [r["key"] for r in hot.collect()] == [7]
    for how in ("inner", "left", "left_anti"):
        names = ["key", "id"] + ["v"] * (how != "left_anti")
        got = common.salted_join(rows, side, "key", "id", hot, how).select(names).collect()
        assert Counter(map(tuple, got)) == Counter(map(tuple, rows.join(side, "key", how).select(names).collect()))


def test_components_of_a_hub_beyond_the_hot_share(spark):
    links = [(0, k) for k in range(1, 900)] + [(5000, k) for k in range(700, 1700)] + [(9000, 9001), (9001, 9002)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == dict.fromkeys([*range(1700), 5000], 0) | dict.fromkeys((9000, 9001, 9002), 9000)


def test_many_copies_and_null_ids_are_dealt(spark):
    rows = [(k, TOGETHER) for k in range(600)] + [(None, TOGETHER)] * 300 + [(1000 + k, f"{TOGETHER} {k} and {k + 1} then {k * 3}") for k in range(40)]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), SketchParams(shingle=4)).collect()
    assert len(got) == len(rows)
    assert {r["component_id"] for r in got if r["id"] is not None and r["id"] < 600} == {0}
    assert all(r["component_id"] is None and r["kept"] for r in got if r["id"] is None)


@pytest.mark.parametrize("law", ["rows", "bytes", "key"])
def test_one_key_with_a_third_of_the_rows(spark, law):
    rows = [(5 if k % 3 == 0 else k, k % 97, f"t{k}") for k in range(3000)]
    got = sharded(spark.createDataFrame(rows, "doc_id long, size long, text string"), Ring(8), law, size=F.col("size")).collect()
    assert Counter((r["doc_id"], r["size"], r["text"]) for r in got) == Counter(rows)
    slots = {}
    for r in got:
        slots.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in slots.values())
    if law == "rows":
        assert max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    if law == "key":
        assert len({r["shard"] for r in got if r["doc_id"] == 5}) == 1


def test_revisits_of_a_hot_payload(spark):
    rows = [(k, "u", "" if k % 3 else f"page {k % 40}") for k in range(1500)] + [(None, "u", "")]
    got = with_revisits(spark.createDataFrame(rows, "page_id long, url string, html string"), Archive()).collect()
    top = {}
    for i, _, html in rows:
        top[html] = max(top.get(html, -1), -1 if i is None else i)
    want = Counter((i, html.encode(), top[html] if i is not None and top[html] > i else None) for i, _, html in rows)
    assert Counter((r["id"], bytes(r["payload"]), r["original"]) for r in got) == want


def test_mix_places_rows_without_an_id_by_their_texts(spark):
    rows = [(None, "w " * (k % 9 + 1), "a") for k in range(300)] + [(k, "w w w", "b") for k in range(50)]
    plan = mix_plan(spark.createDataFrame(rows, "doc_id long, text string, source string")).collect()
    assert len(plan) == 350 and sum(r["taken"] for r in plan if r["source"] == "a") == int(next(r["target"] for r in plan if r["source"] == "a"))


# ---- fits, masses and pivots ----


def test_fit_sees_whole_texts_and_one_label_an_id(spark):
    """Labels are told by what stands after 20,000 bytes; repeated and contradictory labels change nothing."""
    rng = np.random.default_rng(4)
    good, bad = [f"gut{k}" for k in range(60)], [f"arg{k}" for k in range(60)]
    head = " ".join(f"same{k % 50}" for k in range(2500))
    text = lambda words: head + " " + " ".join(rng.choice(words, 3000))
    rows = [(k, text(good if k % 2 else bad)) for k in range(80)]
    docs = spark.createDataFrame(rows + rows[:7], "doc_id long, text string")
    marks = [(k, k % 2) for k in range(70)]
    labels = spark.createDataFrame(marks, "doc_id long, quality int")
    odd = spark.createDataFrame(marks + marks[:9] + [(75, 0), (75, 1), (None, 1), (76, None), (77, 5)], "doc_id long, quality int")
    a, b = fit_quality(docs, labels), fit_quality(docs, odd)
    assert a.weights == b.weights and a.good == b.good and a.bad == b.bad
    scores = {r["doc_id"]: r["score"] for r in quality_scores(docs, a).collect()}
    assert all((scores[k] > 0.5) == (k % 2 == 1) for k in range(80))


def test_sharp_laws_lose_no_segmentation():
    for temperature in (1.0, 0.2, 0.1, 0.05, 0.002):
        t = Lattices(Pieces(PIECES, temperature), 10**6)
        for text, k in (("the ab", 3), ("a", 2)):
            for of in sample_texts([text] * 20, list(range(20)), t, Sampling(k=3, temperature=temperature)):
                assert len({tuple(ids.tolist()) for ids, _ in of}) == k
                assert [f.perturbed for _, f in of] == sorted((f.perturbed for _, f in of), reverse=True)


def test_pivots_follow_from_the_sample():
    rng = np.random.default_rng(2)
    unit = lambda x: x / np.linalg.norm(x, axis=1)[:, None]
    reach, many = np.arccos(0.93), 1e6
    apart = best_pivots(unit(rng.normal(size=(600, 64))), many, reach, RangeJoin())
    centers = rng.normal(size=(20, 64))
    close = best_pivots(unit(centers[rng.integers(0, 20, 600)] + 0.05 * rng.normal(size=(600, 64))), many, reach, RangeJoin())
    assert close > apart and best_pivots(np.ones((1, 64)), many, reach, RangeJoin()) == 1


# ---- odd columns ----


def test_names_of_the_caller_may_clash(spark):
    body = "This is a good sentence with several words in it.\nAnother sentence follows here, and it is different from the first one.\nAnd a third one makes it long enough to be kept by every rule."
    rows = [(1, body, "mine", 3, "s"), (2, body + " More follows here.", "mine", 4, "s"), (3, None, "mine", 5, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, _lq_text string, row int, source string")
    assert sorted(map(tuple, clean_documents(df).collect())) == sorted(rows[:2])
    df = spark.createDataFrame(rows, "doc_id long, text string, score string, _y int, source string")
    model = fit_quality(df, spark.createDataFrame([], "doc_id long, quality int"))
    assert keep_good(df, model).columns == df.columns and quality_scores(df, model).count() == 3
    df = spark.createDataFrame(rows, "doc_id long, text string, passes string, _mix_row int, source string")
    got = mixed(df).collect()
    assert got and all(r["passes"] == "mine" and r["_mix_row"] in (3, 4) for r in got)
    df = spark.createDataFrame(rows, "doc_id long, text string, sample string, ids int, source string")
    assert sampled_pieces(df, PIECES, Sampling(k=1)).count() == 3


def test_ids_that_are_no_numbers_are_null(spark):
    rows = [("x1", TOGETHER), ("7", TOGETHER), ("9", TOGETHER)]
    df = spark.createDataFrame(rows, "doc_id string, text string")
    got = sorted(((r["id"], r["component_id"]) for r in near_duplicates(df, SketchParams(shingle=4)).collect()), key=repr)
    assert got == sorted([(None, None), (7, 7), (9, 7)], key=repr)
    vectors = spark.createDataFrame([("a", [1.0, 0.0], 1), ("4", [1.0, 0.0], 1)], "vec_id string, embedding array<float>, label int")
    assert sorted((map(tuple, near_embeddings(vectors).select("vec_id", "n_links").collect())), key=repr) == sorted([(None, 1), (4, 1)], key=repr)


def test_a_session_without_a_shared_folder_is_refused_off_one_machine():
    from signfold.sources import shared

    class Context:
        master = "spark://somewhere:7077"

        def getCheckpointDir(self):
            return None

        def getConf(self):
            return {}

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        shared.shared_dir(type("Session", (), {"sparkContext": Context()})())
