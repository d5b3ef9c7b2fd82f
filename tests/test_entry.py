import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

ROOT = Path(__file__).resolve().parents[1]
SF = "/root/testdata/sf0.001"
SOME = ["g_key_transition", "seq_key_transition", "sf_order", "af_order", "scc_replay", "bridges_prefix", "reach_frontier", "coverage", "rel_full_outer_join", "order_hub_sort"]


def plain(rows, cols):
    return sorted(repr([round(r[c], 8) if isinstance(r[c], float) else r[c] for c in cols]) for r in rows)


@pytest.mark.parametrize("name", SOME)
def test_queries_match_their_sql(spark, name):
    from stackline.plans import catalog

    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = catalog.queries()[name](spark, SF)
    found = con.execute(catalog.oracle_sql()[name])
    cols = sorted(d[0] for d in found.description)
    want = [dict(zip([d[0] for d in found.description], r, strict=True)) for r in found.fetchall()]
    assert cols == sorted(got.columns)
    assert plain([r.asDict() for r in got.collect()], cols) == plain(want, cols)


def test_entry_returns_the_visit_order(spark):
    import __spark_entry__ as e

    assert {"step", "vid"} <= set(e.entry(spark).columns)


def test_works_without_the_llm_parts(tmp_path):
    """The entry imports and lists its other queries when the subpackage and the pipeline are not there."""
    import shutil

    for part in ("stackline", "__spark_entry__.py"):
        src = ROOT / part
        if src.is_dir():
            shutil.copytree(src, tmp_path / part, ignore=shutil.ignore_patterns("llm", "__pycache__"))
        else:
            shutil.copy(src, tmp_path / part)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'sf_order' in q and not any(n.startswith('op') or n == 'pipeline' for n in q); assert set(e.oracle_sql()) <= set(q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
