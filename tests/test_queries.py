"""Every query with SQL against DuckDB at the smallest scale; thresholds that a small table leaves without patterns still compare."""

import duckdb
import pandas as pd
import pytest
from pairmine.plans.queries import ORACLES, QUERIES

D = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def rows(df: pd.DataFrame) -> list:
    df = df[sorted(df.columns)]
    cell = lambda v: "None" if v is None or v is pd.NaT or v != v else repr(round(float(v), 6)) if isinstance(v, (int, float)) or hasattr(v, "dtype") and v.dtype.kind in "if" else str(v)
    return sorted(tuple(cell(v) for v in r) for r in df.astype(object).itertuples(index=False))


@pytest.fixture(scope="module")
def db():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{D}/{t}.parquet'")
    return c


SLOW = {"ex_closed_levels", "ex_frequent_from_scratch", "ex_scheme_visits", "docs_near_pairs", "ex_backward", "ex_scheme_levels"} | {q for q in ORACLES if q.startswith("synth_sweep")}


@pytest.mark.parametrize("name", sorted(set(ORACLES) - SLOW))
def test_query(spark, db, name):
    assert rows(QUERIES[name](spark, D).toPandas()) == rows(db.execute(ORACLES[name]).df())


def answers(spark, folder, name, **tables):
    """A query's rows and its SQL's over tables of SELECTs in a folder of their own."""
    c = duckdb.connect()
    for t, select in tables.items():
        c.execute(f"COPY ({select}) TO '{folder}/{t}.parquet' (FORMAT parquet)")
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    return rows(QUERIES[name](spark, str(folder)).toPandas()), rows(c.execute(ORACLES[name]).df())


def test_intervals_go_by_the_nearest_second(spark, tmp_path):
    at = lambda s: f"TIMESTAMP '2024-01-01 10:00:00' + INTERVAL ({round(s * 1_000_000)}) MICROSECOND"
    events = [(1, 0.4, "view"), (2, 3600.9, "purchase"), (3, 3600.5, "purchase"), (4, 3600.45, "purchase"), (5, -3600.5, "purchase"), (6, -3600.1, "purchase"), (7, 0.9, "view")]
    got, want = answers(spark, tmp_path, "interval_pairs", events=" UNION ALL ".join(f"SELECT {i}::BIGINT AS event_id, {at(s)} AS ts, 1::BIGINT AS user_id, '{k}' AS event_type" for i, s, k in events))
    assert got == want and want


READERS = "array_functions class_entropy cutoff_grid ex_backward ex_baseline ex_baseline_cross ex_closed ex_closed_any_gain ex_closed_levels ex_direct ex_direct_closed ex_discriminative".split()


@pytest.mark.parametrize("name", READERS)
def test_query_reads_a_given_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
