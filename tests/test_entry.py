import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent


def test_entry_works_without_the_optional_parts(tmp_path):
    """With the training-data folders gone, the rest still imports and keeps its queries."""
    code = f"""
import sys, shutil
shutil.copytree({str(ROOT)!r}, {str(tmp_path / 'repo')!r}, ignore=shutil.ignore_patterns('llm', '.git', 'corpus_pipeline.py', '__pycache__'))
sys.path.insert(0, {str(tmp_path / 'repo')!r})
import __spark_entry__ as e
q = e.queries()
assert 'scan_pruned' in q and 'pipeline' not in q and not any(k.startswith('op') for k in q), sorted(q)
assert set(e.oracle_sql()) <= set(q)
"""
    subprocess.run([sys.executable, "-c", code], check=True, cwd=tmp_path)


def test_oracles_belong_to_queries():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_flagship(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() > 0
