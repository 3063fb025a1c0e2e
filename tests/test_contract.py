import subprocess
import sys

import __spark_entry__


def test_entry(spark):
    df = __spark_entry__.entry(spark)
    assert df.count() == 547 and df.columns == ["a", "b", "p"]


def test_oracles_have_queries():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_rest_stands_alone(tmp_path):
    """Without the text operators the entry still imports and the other queries are there."""
    import shutil
    from pathlib import Path

    root = Path(__spark_entry__.__file__).parent
    shutil.copytree(root / "patternengine", tmp_path / "patternengine", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(root / "__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'w2_match' in q and 'pipeline' not in q and not any(k.startswith('op') for k in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
