"""The pipeline's stages one by one against what they promise, and the guard of the entry."""

import subprocess
import sys
from pathlib import Path

import corpus_pipeline as P
from signfold.llm.common import stored
from signfold.llm.line_quality import line_quality


def test_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns, counts, kept = docs.columns, [docs.count()], docs
    for k, (_, stage) in enumerate(P.STAGES):
        out = stored(stage(spark, kept, small), "test-stage")
        if k < len(P.STAGES) - 1:
            assert out.columns == columns
        if k == 0:
            want = {r["doc_id"] for r in line_quality(docs).where("kept").collect()}
            assert {r["doc_id"] for r in out.collect()} == want
        if k in (1, 2):
            assert {r["doc_id"] for r in out.collect()} <= {r["doc_id"] for r in kept.collect()}
        counts.append(out.count())
        kept = out
    assert counts[0] > counts[1] >= counts[2] > counts[3] > 0 and counts[5] <= 2 * counts[4]
    assert all(r["round_trip"] for r in kept.collect())


def test_empty_table(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").limit(0)
    for k, (_, stage) in enumerate(P.STAGES):
        out = stage(spark, docs, small)
        assert out.count() == 0
        docs = out if k < len(P.STAGES) - 1 else docs


def test_entry_without_llm(tmp_path):
    root = Path(P.__file__).parent
    code = "import sys; sys.path.insert(0, '.'); import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') or n == 'pipeline' for n in q); e.oracle_sql()"
    for name in ("__spark_entry__.py", "signfold"):
        (tmp_path / name).symlink_to(root / name) if name.endswith(".py") else None
    subprocess.run(["cp", "-r", str(root / "signfold"), str(tmp_path)], check=True)
    subprocess.run(["rm", "-r", str(tmp_path / "signfold/llm")], check=True)
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True)
