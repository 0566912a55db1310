import duckdb
import pandas as pd
import pytest

import __spark_entry__ as entry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SAMPLE = ["two_stage_cuts", "segment_parallel_cuts", "regional_loss_cuts", "dedup_ratio_by_source", "generations_pages", "core_allocation", "ingest_session", "segment_entry_cut", "share_matrix"]


def values(frame):
    cols = sorted(frame.columns)
    return cols, sorted((tuple(None if pd.isna(x) else x for x in row) for row in frame[cols].astype(object).values.tolist()), key=str)


@pytest.mark.parametrize("name", SAMPLE)
def test_query_equals_its_oracle(spark, sf, name):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got, want = values(entry.queries()[name](spark, sf).toPandas()), values(con.sql(entry.oracle_sql()[name]).df())
    assert got == want


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["ingested_chunks", "index_after_ingest", "known_chunks"])
def test_ingestion_reads_sources_of_any_name(spark, tmp_path, name):
    rows = [(1, "x" * 300, "en", "web"), (2, "x" * 256 + "y", "en", None), (3, "z" * 600, "de", "book"), (4, "z" * 512, "de", "web"), (5, None, "de", "web")]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    got, want = entry.queries()[name](spark, str(tmp_path)).toPandas(), con.sql(entry.oracle_sql()[name]).df()
    assert values(got) == values(want)
    if name != "known_chunks":
        assert (got["refs"] if "refs" in got else got["new_chunks"])[0] == (9 if "refs" in got else 3)
