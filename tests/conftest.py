import duckdb
import pandas as pd
import pytest
from pyspark.sql import SparkSession

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="session")
def spark(tmp_path_factory):
    s = (
        SparkSession.builder.master("local[4]").appName("tests")
        .config("spark.sql.shuffle.partitions", "4").config("spark.driver.memory", "4g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC")
        .config("spark.checkpoint.dir", str(tmp_path_factory.mktemp("checkpoint"))).getOrCreate()
    )
    s.sparkContext.setLogLevel("ERROR")
    yield s
    s.stop()


def plain(v):
    """A cell as text: nulls alike, and whole numbers whatever type pandas gave a column with nulls."""
    if pd.api.types.is_scalar(v) and pd.isna(v):
        return "null"
    return str(int(v)) if isinstance(v, float) and v.is_integer() else str(v)


def rows_of(pdf):
    pdf = pdf[sorted(pdf.columns)]
    return sorted(tuple(map(plain, r)) for r in pdf.itertuples(index=False))


@pytest.fixture(scope="session")
def duck():
    def run(sql, sf=SF, **frames):
        c = duckdb.connect()
        for t in TABLES:
            if t in frames:
                c.register(t, frames[t])
            else:
                c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
        return c.execute(sql).df()

    return run
