import duckdb
import pytest


@pytest.fixture
def docs_of(spark):
    def make(texts, **more):
        rows = [(i, t, "en", f"s{i % 2}", len(t) if t is not None else None) for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")

    return make


@pytest.fixture
def saved(tmp_path):
    """Writes documents as a table and gives its folder."""

    def put(df, name="documents"):
        df.write.mode("overwrite").parquet(str(tmp_path / f"{name}.parquet"))
        return str(tmp_path)

    return put


@pytest.fixture
def duck():
    def run(folder, sql):
        con = duckdb.connect()
        con.sql(f"create view documents as select * from '{folder}/documents.parquet/*.parquet'")
        rel = con.sql(sql)
        return rel.columns, rel.fetchall()

    return run
