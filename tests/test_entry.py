"""The entry module, whole and without its optional part."""

from __future__ import annotations

import shutil
import subprocess
import sys
from pathlib import Path

ROOT = Path(__file__).resolve().parent.parent
PROBE = "import __spark_entry__ as e; q, o = e.queries(), e.oracle_sql(); print(len(q), len(o), sum(n.startswith('op') or n == 'pipeline' for n in q)); assert set(o) <= set(q) and 'q_redirects' in q"


def probe(folder):
    return subprocess.run([sys.executable, "-c", PROBE], cwd=folder, capture_output=True, text=True, check=True).stdout.split()


def test_the_rest_stands_without_the_optional_folders(tmp_path):
    own = shutil.ignore_patterns(".git", "__pycache__", ".pytest_cache")
    for kept_pipeline in (True, False):
        folder = tmp_path / str(kept_pipeline)
        shutil.copytree(ROOT, folder, ignore=own)
        shutil.rmtree(folder / "pagestream" / "llm", ignore_errors=True)
        if not kept_pipeline:
            (folder / "corpus_pipeline.py").unlink(missing_ok=True)
        queries, oracles, optional = probe(folder)
        assert int(queries) > 130 and int(oracles) > 100 and int(optional) == 0


def test_no_other_module_imports_the_optional_part():
    for path in (ROOT / "pagestream").rglob("*.py"):
        if "llm" not in path.relative_to(ROOT / "pagestream").parts:
            assert "pagestream.llm" not in path.read_text(), path
