import ast
import pathlib

ROOT = pathlib.Path(__file__).resolve().parent.parent


def test_every_sql_has_its_query():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())
    assert len(e.queries()) > 80


def test_nothing_else_imports_the_pipeline_operators():
    for path in (ROOT / "walklog").rglob("*.py"):
        if "llm" in path.relative_to(ROOT / "walklog").parts:
            continue
        for node in ast.walk(ast.parse(path.read_text())):
            names = [a.name for a in node.names] if isinstance(node, ast.Import) else [node.module or ""] if isinstance(node, ast.ImportFrom) else []
            assert not any(n.startswith("walklog.llm") for n in names), path


def test_entry_runs(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 26
