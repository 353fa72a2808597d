"""Quality rules, classifier, mixing, token counts, sampling and sharding."""

import re
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from signfold.llm import queries as Q
from signfold.llm.byte_bpe import Encoder, token_counts, whole_tokens
from signfold.llm.compress_quality import Fit, fit_quality, fit_texts, keep_good, quality_scores
from signfold.llm.line_quality import clean_documents, line_passes, line_quality
from signfold.llm.mixing import LATE, Mix, demand_time, mix_plan, mixed, pieces, source_targets
from signfold.llm.piece_sampling import Lattices, Pieces, Sampling, sample_texts, sampled_pieces
from signfold.llm.ring_sharding import Ring, settle, sharded

WORD = re.compile("[^\x20\x09-\x0d]+")
BPE, PIECES = Q.tokenizer_path("byte_bpe_50k.json"), Q.tokenizer_path("piece_bpe_32k.model")
ODD = ["", None, " ", "\n\n", "a", "one two\none two\n\none two", "x " * 3000, "é€😀 \x85\xa0 \x1c tab\t", "<|endoftext|> don't<|endoftext|>", "日本語 テキスト", "a" * 20000, "ab cd ef gh ij kl mn op " * 3]


def odd_frame(spark):
    rows = [(k, t, "clash", None) for k, t in enumerate(ODD)] + [(None, "null id here", "x", None), (0, "", "clash", None), (0, "", "clash", None)]
    return spark.createDataFrame(rows, "doc_id long, text string, n_words string, source string")


def base_measures(text):
    t = text or ""
    w, lines = WORD.findall(t), [x for x in t.split("\n") if WORD.search(x)]
    windows = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
    twice = {k for k, n in Counter(windows).items() if n > 1}
    covered = {p for k, x in enumerate(windows) if x in twice for p in range(k, k + 8)}
    n = len(w)
    return n, sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(covered), n < 20 or 100 * len(covered) > 30 * n


def test_base_measures(spark, small):
    for df in (odd_frame(spark), spark.read.parquet(f"{small}/documents.parquet")):
        names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"]
        texts = df.select("doc_id", "text").collect()
        got = Counter((r["doc_id"], *[r[c] for c in names]) for r in line_quality(df).collect())
        assert got == Counter((r["doc_id"], *base_measures(r["text"])) for r in texts)


def test_line_rules(spark):
    lines = {"A plain sentence stands here.": True, "Und er sagte: „gut“ und ging?": True, "home | about | news | contact": False, "Log in": False, "All rights reserved.": False, "Thou### art&&& here***": False, "SHOUTING!! ALL!! THE!! TIME!!": False, "no end and short": False, "": True, "First part ends. Then it goes on without an end here": True}
    rows = spark.createDataFrame([(k,) for k in lines], "x string").select("x", line_passes(F.col("x")).alias("ok")).collect()
    assert {r["x"]: r["ok"] for r in rows} == lines
    body = "This is a good sentence with several words in it.\n" * 1 + "Another sentence follows here, and it is different from the first.\nAnd a third one makes it long enough to be kept by every rule."
    df = spark.createDataFrame([(1, body + "\nhome | about | news | contact", 7), (2, "home | about | news | contact\n" * 30, 8), (3, None, 9)], "doc_id long, text string, n_chars long")
    got = clean_documents(df).collect()
    assert [(r["doc_id"], r["text"], r["n_chars"]) for r in got] == [(1, body, len(body))]
    assert clean_documents(df.limit(0)).count() == 0


def test_classifier(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    model = fit_quality(docs, labels)
    got = {r["doc_id"]: r for r in quality_scores(docs, model).collect()}
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    held = [k for k in known if zlib.crc32(str(k).encode()) % 4 == 2]
    assert all(got[k]["held_out"] == (zlib.crc32(str(k).encode()) % 4 == 2) for k in got)
    assert sum(got[k]["predicted"] == known[k] for k in held) / len(held) > 0.85
    assert {r["doc_id"] for r in keep_good(docs, model).collect()} == {k for k, r in got.items() if r["score"] >= 0.7}
    odd = quality_scores(odd_frame(spark), model).collect()
    assert len(odd) == len(ODD) + 3 and all(0 <= r["score"] <= 1 for r in odd)


def test_classifier_accuracy_and_labels_unseen(spark):
    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    flipped = labels.withColumn("quality", F.when(F.pmod(F.crc32(F.encode(F.col("doc_id").cast("string"), "utf-8")), F.lit(4)) == 2, 1 - F.col("quality")).otherwise(F.col("quality")).cast("int"))
    a, b = fit_quality(docs, labels), fit_quality(docs, flipped)
    assert a.weights == b.weights and a.good == b.good
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    rows = [r for r in quality_scores(docs, a).collect() if r["held_out"] and r["doc_id"] in known]
    assert sum(r["predicted"] == known[r["doc_id"]] for r in rows) / len(rows) > 0.93


def test_classifier_without_labels(spark):
    assert fit_texts([]).prior == 0.5 and fit_texts([("a", 1)] * 9).prior == 1.0
    docs = spark.createDataFrame([(1, "text"), (2, None)], "doc_id long, text string")
    model = fit_quality(docs, spark.createDataFrame([], "doc_id long, quality int"), Fit(sample=10))
    assert [r["score"] for r in quality_scores(docs, model).collect()] == [0.5, 0.5]


def test_mixing_targets(spark):
    sizes = spark.createDataFrame([("b", 1000), ("a", 100), (None, 300), ("c", 0)], "source string, source_size long")
    got = {r["source"]: r for r in source_targets(sizes).collect()}
    assert [got[k]["rank"] for k in ("a", "b", "c", None)] == [0, 1, 2, 3] and got["c"]["target"] == 0
    assert abs(sum(r["target"] for r in got.values()) - 1.5 * 1400) < 1e-6
    assert got["a"]["target"] == 200 and all(r["target"] <= 2 * r["source_size"] + 1e-9 for r in got.values())
    assert got[None]["target"] == 600 and got["b"]["target"] == 1300  # both others are full


def test_mixing_plan(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = mix_plan(docs, Mix(buckets=3)).collect()
    again = mix_plan(docs.repartition(7), Mix(buckets=64)).collect()
    assert sorted((r["id"], r["taken"]) for r in rows) == sorted((r["id"], r["taken"]) for r in again)
    taken, target = defaultdict(int), {}
    for r in rows:
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"] and sum(p["words"] for p in r["passes"]) == r["taken"]
        assert all(0 <= p["position"] <= 1 for p in r["passes"])
    assert all(taken[s] == int(target[s]) for s in target)
    sequence = mixed(docs)
    words = sum(len(WORD.findall(r["text"])) for r in sequence.collect())
    assert sequence.columns == docs.columns and words == sum(taken.values())


def test_demand_is_inverted(spark):
    for knots in Mix().schedules:
        parts = pieces(knots)
        segments = F.array(*[F.struct(*[F.lit(float(v)).alias(k) for k, v in p.items()]) for p in parts])
        df = spark.range(21).select((F.col("id") / 20).alias("share")).select("share", demand_time(F.col("share"), segments).alias("t"))
        for r in df.collect():
            p = next(p for p in parts if p["after"] >= r["share"] or p is parts[-1])
            x = r["t"] - p["t0"]
            assert abs(p["before"] + p["w0"] * x + p["slope"] * x * x / 2 - r["share"]) < 1e-9
    assert len(pieces(LATE)) == 2


def test_mixing_edges(spark):
    got = mix_plan(odd_frame(spark)).collect()
    assert len(got) == len(ODD) + 3 and all(r["taken"] <= 2 * r["size"] for r in got)
    assert mix_plan(odd_frame(spark).limit(0)).count() == 0
    assert mixed(odd_frame(spark)).columns == ["doc_id", "text", "n_words", "source"]


def test_token_counts_equal_the_library(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(BPE)
    df = odd_frame(spark)
    want = Counter((r["doc_id"], len((r["text"] or "").encode()), len(t.encode(r["text"] or "", add_special_tokens=False).ids)) for r in df.collect())
    assert Counter((r["doc_id"], r["n_bytes"], r["n_tokens"]) for r in token_counts(df, BPE).collect()) == want
    whole = whole_tokens(BPE)
    assert len(whole) > 45_000 and all(t.encode(s, add_special_tokens=False).ids == [i] for s, i in list(whole.items())[:3000])


def test_pre_tokens_of_any_character():
    from tokenizers import Tokenizer

    t, e = Tokenizer.from_file(BPE), Encoder(BPE, whole_tokens(BPE), list)
    rng = np.random.default_rng(5)
    blocks = [(32, 127), (0, 256), (0x100, 0x600), (0x2000, 0x3100), (0x4E00, 0x9FFF), (0x1F300, 0x1FAFF)]
    for _ in range(1500):
        chars = [int(rng.integers(*blocks[rng.integers(len(blocks))])) for _ in range(rng.integers(1, 14))]
        text = "".join(map(chr, chars))
        assert sum(e.encode(text), []) == t.encode(text, add_special_tokens=False).ids, repr(text)


def segmentations(p, unit):
    out = []

    def go(i, ids, w):
        if i == len(unit):
            out.append((tuple(ids), w))
            return
        for j in range(i + 1, len(unit) + 1):
            if unit[i:j] in p.log:
                go(j, ids + [p.log[unit[i:j]][0]], w + p.log[unit[i:j]][1])
        if unit[i] not in p.log:
            s = p.spelled(unit[i])
            go(i + 1, ids + s, w + p.byte_log * len(s))

    go(0, [], 0.0)
    top = max(w for _, w in out)
    z = top + np.log(sum(np.exp(w - top) for _, w in out))
    return {a: w - z for a, w in out}


def test_samples_without_replacement():
    p = Pieces(PIECES, temperature=3.0)
    full, n, k = segmentations(p, "▁the▁ab"), 6000, 3
    t, first, held = Lattices(p, 10**6), Counter(), Counter()
    for of in sample_texts(["the ab"] * n, list(range(n)), t, Sampling(k=k, temperature=3.0)):
        ids = [tuple(i.tolist()) for i, _ in of]
        assert len(set(ids)) == k and [f.perturbed for _, f in of] == sorted((f.perturbed for _, f in of), reverse=True)
        assert all(abs(f.log - full[i]) < 1e-9 and 0 < f.inclusion <= 1 for i, (_, f) in zip(ids, of, strict=True))
        first[ids[0]] += 1
        held.update(ids)
    rng = np.random.default_rng(1)
    keys, logs = list(full), np.array(list(full.values()))
    sets = np.argsort(-(logs + rng.gumbel(size=(n, len(keys)))), axis=1)[:, :k]
    want = Counter(keys[j] for row in sets for j in row)
    for s in keys:
        assert abs(first[s] / n - np.exp(full[s])) < 0.03
        assert abs(held[s] - want[s]) / n < 0.04


def test_samples_round_trip_and_rerun(spark):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=PIECES)
    df = odd_frame(spark)
    rows = sampled_pieces(df, PIECES, Sampling(k=3), with_ids=True).collect()
    texts = {r["doc_id"]: r["text"] or "" for r in df.collect()}
    assert all(r["round_trip"] and library.decode(r["ids"]) == texts[r["doc_id"]] for r in rows)
    again = sampled_pieces(df.repartition(3), PIECES, Sampling(k=3, batch_units=1, most_edges=10), with_ids=True).collect()
    pick = lambda rows: sorted((str(r["doc_id"]), r["sample"], tuple(r["ids"])) for r in rows)
    assert pick(rows) == pick(again)
    assert len([r for r in rows if r["doc_id"] == 4]) == 2  # "a" has two segmentations
    assert sampled_pieces(df.limit(0), PIECES).count() == 0


@pytest.mark.parametrize("law", ["rows", "bytes", "key"])
def test_sharding(spark, law):
    df = spark.range(3000).select(F.col("id").alias("doc_id"), (F.pmod(F.xxhash64("id"), F.lit(900)) + 8).alias("size"))
    got = sharded(df, Ring(24), law, size=F.col("size")).collect()
    slots, load, at = defaultdict(list), Counter(), {r["doc_id"]: r["shard"] for r in got}
    for r in got:
        slots[r["shard"]].append(r["slot"])
        load[r["shard"]] += r["size"]
    assert len(at) == 3000 and all(sorted(v) == list(range(len(v))) for v in slots.values())
    more = {r["doc_id"]: r["shard"] for r in sharded(df, Ring(25), law, size=F.col("size")).collect()}
    moved = sum(at[k] != more[k] for k in at)
    if law == "rows":
        assert {len(v) for v in slots.values()} == {125} and moved < 600
    elif law == "bytes":
        assert max(load.values()) - min(load.values()) < 0.1 * sum(load.values()) / 24 and moved < 600
    else:
        assert all(r["grown_shard"] == more[r["doc_id"]] for r in got) and all(more[k] in (at[k], 24) for k in at)


def test_settling_by_hand():
    assert settle([5, 1, 4], [0, 1, 0], [6, 4]) == [[(0, 5, 0)], [(0, 1, 1)], [(0, 1, 0), (1, 4, 1)]]


def test_sharding_edges(spark):
    got = sharded(odd_frame(spark).withColumn("shard", F.lit("clash")), Ring(4)).collect()
    assert len(got) == len(ODD) + 3 and max(Counter(r["shard"] for r in got).values()) - min(Counter(r["shard"] for r in got).values()) <= 1
    assert sharded(odd_frame(spark).limit(0), Ring(4)).count() == 0


@pytest.mark.parametrize("name", sorted(Q.oracle_sql()))
def test_queries_equal_their_sql(spark, small, name):
    con = duckdb.connect()
    for t in ("documents", "pages", "embeddings", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    df = Q.queries()[name](spark, small)
    said = con.execute(Q.oracle_sql()[name])
    names = [x[0] for x in said.description]
    assert sorted(names) == sorted(df.columns)
    got = Counter(tuple(repr(r[c]) for c in sorted(names)) for r in df.collect())
    assert got == Counter(tuple(repr(r[names.index(c)]) for c in sorted(names)) for r in said.fetchall())
