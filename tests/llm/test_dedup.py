"""op1 and op4 against all pairs, and their edges."""

import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from signfold.llm import queries as Q
from signfold.llm.components import components
from signfold.llm.embedding_dedup import RangeJoin, near_embeddings
from signfold.llm.minhash_dedup import Registers, SketchParams, near_duplicates, shingle_set, similarity_likelihood, without_near_duplicates

WORD = re.compile("[^\x20\x09-\x0d]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def roots(ids, links):
    up = {i: i for i in ids}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in links:
        x, y = top(a), top(b)
        up[max(x, y)] = min(x, y)
    return {i: top(i) for i in ids}


def brute_documents(rows, k, percent):
    sets = {}
    for i, text in rows:
        w = WORD.findall((text or "").translate(LOWER))
        sets[i] = frozenset(tuple(w[j : j + k]) for j in range(max(1, len(w) - k + 1))) if w else frozenset()
    ids = sorted(sets)
    links = [(a, b) for n, a in enumerate(ids) for b in ids[n + 1 :] if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    root = roots(ids, links)
    return {i: (len(sets[i]), root[i], root[i] == i) for i in ids}


def documents(n=160):
    random.seed(7)
    words = [f"w{k}" for k in range(400)]
    base = [[random.choice(words) for _ in range(random.randrange(30, 120))] for _ in range(12)]
    rows = []
    for i in range(n):
        text = list(random.choice(base))
        for _ in range(random.choice([0, 0, 1, 2, 3, 5, 8])):
            text[random.randrange(len(text))] = random.choice(words).upper()
        rows.append((i * 3, " ".join(text)))
    return rows + [(1000, None), (1001, ""), (1002, " \t\n"), (1003, "a b"), (1004, "A  b"), (1005, "a b c"), (1006, "x " * 5000)]


@pytest.mark.parametrize("crowd", [48, 1])
def test_documents_equal_all_pairs(spark, crowd):
    rows = documents()
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"id": F.lit("clash"), "rep": F.lit(1), "kept": F.lit(None).cast("boolean")})
    got = near_duplicates(df, SketchParams(shingle=4, crowd=crowd, block=16))
    assert {r["id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in got.collect()} == brute_documents(rows, 4, 80)


def test_stage_keeps_one_of_each_group_and_all_columns(spark):
    rows = documents(60)
    df = spark.createDataFrame([(i, t, "en", i % 3) for i, t in rows], "doc_id long, text string, lang string, n long")
    got = without_near_duplicates(df)
    want = {i for i, v in brute_documents(rows, 5, 80).items() if v[2]}
    assert got.columns == df.columns and {r["doc_id"] for r in got.collect()} == want


def test_document_edges(spark):
    schema = "doc_id long, text string"
    assert near_duplicates(spark.createDataFrame([], schema), SketchParams(shingle=4)).count() == 0
    rows = [(None, "one two three four five"), (5, "one two three four five"), (5, "one two three four five"), (5, "other words are in here now"), (2, "other words are in here now")]
    got = sorted(map(tuple, near_duplicates(spark.createDataFrame(rows, schema), SketchParams(shingle=4)).collect()), key=repr)
    assert got == sorted([(None, 2, None, True), (5, 2, 2, False), (5, 2, 2, False), (5, 3, 2, False), (2, 3, 2, True)], key=repr)


def test_registers_merge_and_tell_similarity():
    p, hashes = SketchParams(shingle=1, bands=64), {}
    hashes = type("H", (dict,), {"__missing__": lambda self, w: hash(w) & (1 << 64) - 1})()
    a, b = shingle_set(" ".join(f"x{k}" for k in range(900)), 1, hashes), shingle_set(" ".join(f"x{k}" for k in range(100, 1000)), 1, hashes)
    regs = Registers(p)
    assert (regs.of(np.union1d(a, b)) == np.maximum(regs.of(a), regs.of(b))).all()
    best, _, _ = similarity_likelihood(regs.of(a)[None], regs.of(b)[None], np.array([900.0]), np.array([900.0]), p.base)
    assert abs(best[0] - 0.8) < 0.12


def test_components_of_long_paths_and_hubs(spark):
    links = [(k, k + 1) for k in range(40)] + [(100, k) for k in range(101, 160)] + [(200, 200), (300, None)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(links, "a long, b long")).collect()}
    assert got == dict.fromkeys(range(41), 0) | dict.fromkeys(range(100, 160), 100)
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def vectors(n=300):
    rng = np.random.default_rng(3)
    centers = rng.normal(size=(6, 8))
    rows = []
    for i in range(n):
        v = centers[i % 6] + rng.normal(size=8) * rng.choice([0.02, 0.2, 0.6])
        rows.append((i, [float(np.float32(x)) for x in v], i % 4 if i % 11 else None))
    return rows + [(900, rows[0][1], 0), (901, rows[0][1], 0), (902, [0.0] * 8, 0), (903, None, 0), (904, [1.0, None] + [0.0] * 6, 0), (905, [float("nan")] * 8, 0), (906, [float("inf")] * 8, 0), (907, [], 0), (908, [1.0, 2.0], 0)]


@pytest.mark.parametrize("sizes", [{}, {"cell": 8, "block": 5, "pivots": 9}, {"cell": 4, "block": 1000, "sample": 20}])
def test_embeddings_equal_all_pairs(spark, sizes):
    rows = vectors()
    unit = {i: np.array(v) / np.linalg.norm(v) for i, v, label in rows if label is not None and v and None not in v and np.isfinite(v).all() and any(v)}
    label = {i: x for i, _, x in rows}
    pairs = [(a, b) for a in unit for b in unit if a < b and label[a] == label[b] and len(unit[a]) == len(unit[b]) and unit[a] @ unit[b] >= 0.93]
    root = roots([r[0] for r in rows], pairs)
    n = {i: sum(i in p for p in pairs) for i in root}
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").withColumn("group", F.lit(1))
    got = near_embeddings(df, RangeJoin(**sizes)).collect()
    assert {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in got} == {i: (n[i], root[i], root[i] == i) for i in root}


def test_embedding_edges(spark):
    schema = "vec_id long, embedding array<float>, label int"
    assert near_embeddings(spark.createDataFrame([], schema)).count() == 0
    got = near_embeddings(spark.createDataFrame([(None, [1.0, 0.0], 1), (3, [2.0, 0.0], 1), (3, [2.0, 0.0], 1)], schema)).collect()
    assert sorted(map(tuple, got), key=repr) == sorted([(None, 2, None, True), (3, 2, 3, True), (3, 2, 3, True)], key=repr)


def test_queries_on_small_tables(spark, small):
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{small}/documents.parquet").collect()]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in Q.op4_setsketch_dedup(spark, small).collect()}
    assert got == brute_documents(docs, 4, 80)
    rows = spark.read.parquet(f"{small}/embeddings.parquet").count()
    assert Q.op1_pivot_range_join(spark, small).count() == rows
