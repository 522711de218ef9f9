from __future__ import annotations

import subprocess
import sys
from pathlib import Path

import __spark_entry__

ROOT = Path(__file__).parent.parent


def test_entry_and_names(spark):
    assert __spark_entry__.entry(spark).count() > 0
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_imports_without_the_optional_parts(tmp_path):
    for p in ROOT.iterdir():
        if p.name not in ("claimjoin", "corpus_pipeline.py", ".git"):
            (tmp_path / p.name).symlink_to(p)
    (tmp_path / "claimjoin").mkdir()
    for p in (ROOT / "claimjoin").iterdir():
        if p.name != "llm":
            (tmp_path / "claimjoin" / p.name).symlink_to(p)
    code = "import __spark_entry__ as e; q = e.queries(); assert 'j3_verdicts' in q and not any(n.startswith('op') for n in q)"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PYTHONPATH": str(tmp_path), "PATH": "/usr/bin"})
