import __spark_entry__ as entry


def test_names_and_sql_fit():
    q, sql = entry.queries(), entry.oracle_sql()
    assert len(q) > 90 and set(sql) <= set(q)


def test_flagship_finds_planted_windows(spark):
    assert entry.entry(spark).filter("dist < 1e-3").select("query_id").distinct().count() >= 50


def test_names_need_no_session():
    """The queries and their SQL can be listed before any session is there."""
    import pathlib
    import subprocess
    import sys

    root = pathlib.Path(__file__).resolve().parents[1]
    code = "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"
    assert subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, timeout=120).returncode == 0
