"""Queries that follow their given tables: on other rows, and on none, they give the rows of their SQL."""

import shutil
from pathlib import Path

import duckdb
import pytest

from stcorr.registry import ORACLES, QUERIES
from test_registry import TABLES, _plain

NAMES = ["c_critical_r", "c_degenerate", "c_p_exact", "i_common_cause", "k_gamma", "o_32_recursive", "t_keys", "u_threshold_grid"]
#: What is kept of a table; the others stay as they are.
FEW = {"orders": "o_orderdate < '1996-04-01' and o_orderpriority <> '5-LOW' and o_orderstatus <> 'P'", "lineitem": "l_returnflag = 'R'", "events": "day(ts) between 2 and 3 and event_type <> 'click'"}
NONE = {"orders": "false", "events": "false"}


@pytest.fixture(scope="module")
def changed(sf, tmp_path_factory):
    out = {}
    for name, kept in (("few", FEW), ("none", NONE)):
        folder = out[name] = tmp_path_factory.mktemp(name)
        for t in TABLES:
            if t in kept:
                duckdb.sql(f"copy (select * from '{sf}/{t}.parquet' where {kept[t]}) to '{folder}/{t}.parquet' (format parquet)")
            else:
                shutil.copy(Path(sf) / f"{t}.parquet", folder)
    return out


def _rows(spark, name, folder):
    df = QUERIES[name](spark, str(folder))
    return sorted(tuple(_plain(r[c]) for c in sorted(df.columns)) for r in df.collect())


def _sql_rows(name, folder):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet'")
    rel = con.sql(ORACLES[name])
    at = [rel.columns.index(c) for c in sorted(rel.columns)]
    return sorted(tuple(_plain(r[i]) for i in at) for r in rel.fetchall())


@pytest.mark.parametrize("name", NAMES)
def test_query_follows_its_tables(spark, sf, changed, name):
    few, none = (_rows(spark, name, changed[x]) for x in ("few", "none"))
    assert few == _sql_rows(name, changed["few"]) and none == _sql_rows(name, changed["none"])
    assert few != none and (name == "c_degenerate" or few != _rows(spark, name, sf))
