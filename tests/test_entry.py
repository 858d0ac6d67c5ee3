"""The entry offers its queries with or without the training-data operators, and hides no other missing module."""

import ast
import os
import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parents[1]
BLOCKED = """
import sys
class Absent:
    def find_spec(self, name, path=None, target=None):
        if name == {name!r}:
            raise ModuleNotFoundError("No module named " + name, name=name)
sys.meta_path.insert(0, Absent())
import __spark_entry__ as entry
names = entry.queries()
print(len(names), sum(n.startswith("op") for n in names), "pipeline" in names)
"""


def offered(name: str) -> subprocess.CompletedProcess:
    return subprocess.run([sys.executable, "-c", BLOCKED.format(name=name)], cwd=ROOT, capture_output=True, text=True, check=False)


@pytest.mark.parametrize("name", ["ndv.llm", "corpus_pipeline"])
def test_absent_operators(name):
    out = offered(name)
    assert out.returncode == 0, out.stderr
    assert out.stdout.split()[-1] == "False"
    assert int(out.stdout.split()[0]) > 100


def test_other_missing_modules_are_told():
    if not (ROOT / "ndv" / "llm").exists():
        pytest.skip("the operators are not installed")
    out = offered("ahocorasick")
    assert out.returncode != 0 and "ahocorasick" in out.stderr


ALONE = """
import sys
sys.path.insert(0, {root!r})
from pyspark.sql import SparkSession
import __spark_entry__ as entry
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
print([tuple(r) for r in entry.queries()[{name!r}](s, "/root/testdata/sf0.001").collect()])
s.stop()
"""


def without_the_folder(name: str, folder: Path) -> list[tuple]:
    """Rows of a query whose Python workers have the package from the sent zip only."""
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    out = subprocess.run([sys.executable, "-c", ALONE.format(root=str(ROOT), name=name)], cwd=folder, env=env, capture_output=True, text=True, check=False)
    assert out.returncode == 0, out.stderr[-2000:]
    return ast.literal_eval(out.stdout.strip().splitlines()[-1])


def test_workers_read_the_calibration_from_the_sent_zip(tmp_path):
    rows = without_the_folder("r_statements", tmp_path)
    assert len(rows) == 11 and all(holds for _, holds in rows)


def test_sql_functions_estimate_from_the_sent_zip(tmp_path):
    rows = without_the_folder("sql_functions", tmp_path)
    assert len(rows) == 5 and all(same and merged for _, same, merged in rows)
