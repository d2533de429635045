"""The entry module without the optional folders."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def names(folder):
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(*e.queries()); print(*e.oracle_sql())"], cwd=folder, capture_output=True, text=True, check=True, env={**os.environ, "PYTHONPATH": ""})
    return [set(line.split()) for line in said.stdout.splitlines()]


def test_queries_without_the_optional_folders(tmp_path):
    for kept in ("all", "folder without modules", "none"):
        target = tmp_path / kept.replace(" ", "_")
        shutil.copytree(ROOT, target, ignore=shutil.ignore_patterns(".git", "__pycache__", "*.json"))
        if kept != "all" and (target / "lazylink/llm").exists():
            shutil.rmtree(target / "lazylink/llm")
            shutil.rmtree(target / "tests/llm", ignore_errors=True)
        if kept == "folder without modules":
            (target / "lazylink/llm/__pycache__").mkdir(parents=True)
        queries, oracles = names(target)
        assert oracles <= queries and "certain_greedy_topk" in queries
        assert kept == "all" or not any(n.startswith("op") and n[2].isdigit() or n == "pipeline" for n in queries)
