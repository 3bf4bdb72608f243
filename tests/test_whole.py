"""Registered queries on tables deeper than the given ones: nothing is cut off."""

from closure_engine import queries


def pairs(df):
    return {tuple(r) for r in df.collect()}


def parts(spark, folder, n):
    spark.range(n).selectExpr("id AS p_partkey", "2 AS p_size").write.parquet(f"{folder}/part.parquet")
    return str(folder)


def test_walk_paths_to_the_deepest_part(spark, tmp_path):
    want = {(k, ">".join(str(k >> i) for i in range(k.bit_length() + 1))) for k in range(1, 5000)}
    assert pairs(queries.walk_paths(spark, parts(spark, tmp_path, 5000))) == want


def test_both_bound_meets_at_the_top_of_a_deep_tree(spark, tmp_path):
    n = 70_000
    chain = lambda x: [x >> i for i in range(x.bit_length() + 1)]
    want = set()
    for k in range(20):
        up, down = chain(n - 1 - k), chain((n - 1 - k) // 2 - k % 3)
        want |= {(k, i) for i in range(1, len(up)) if i <= len(down) and up[i] == down[i - 1]}
    assert max(i for _, i in want) == 17
    assert pairs(queries.linear_both_bound(spark, parts(spark, tmp_path, n))) == want


def test_single_wavefront_follows_a_long_chain(spark, tmp_path):
    n = 45
    spark.range(n).selectExpr("id AS o_orderkey", "0L AS o_custkey", "timestamp '2020-01-01' + make_interval(0, 0, 0, cast(id AS int)) AS o_orderdate").write.parquet(f"{tmp_path}/orders.parquet")
    goals = [(k, k, (7 * k + 3) % n) for k in range(20)] + [(k + 100, k, k + 3) for k in range(20)] + [(k + 200, k, n + k) for k in range(5)]
    want = {(q, c - a) for q, a, c in goals if a < c < n}
    assert max(i for _, i in want) > 30
    assert pairs(queries.queries()["single_wavefront"](spark, str(tmp_path))) == want


def test_without_the_removable_parts(tmp_path):
    """The rest imports and registers its queries when the subpackage, its tests and the pipeline are deleted."""
    import shutil
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parents[1]
    copy = tmp_path / "copy"
    shutil.copytree(root, copy, ignore=shutil.ignore_patterns(".git", "__pycache__", "llm", "corpus_pipeline.py", ".pytest_cache"))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) > 100 and not any(n.startswith('op') or n == 'pipeline' for n in q); assert set(e.oracle_sql()) <= set(q); print('fine')"
    assert subprocess.run([sys.executable, "-c", code], cwd=copy, capture_output=True, text=True, check=True).stdout.strip() == "fine"
    used = [p for p in (copy / "closure_engine").rglob("*.py") if "llm" in p.read_text()]
    assert used == []
    subprocess.run([sys.executable, "-m", "pytest", "-q", "--collect-only", "tests"], cwd=copy, capture_output=True, check=True)
