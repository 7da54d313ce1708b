"""Queries over all rows and blocks against their SQL."""

import os

import duckdb
import pytest

from intlists.plans import registry

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in os.listdir(SF):
        con.execute(f"create view {t.split('.')[0]} as select * from '{SF}/{t}'")
    return con


@pytest.mark.parametrize("key", ["join_null_safe", "udtf_tiles", "parse_greedy", "parse_optimal", "reshape_posexplode", "fn_array"])
def test_whole_query_equals_its_sql(spark, duck, key):
    sql = registry.oracle_sql()[key]
    assert "stream = 'docids'" not in sql and "[1:" not in sql and "doc_id < 60" not in sql and "block_no = 0" not in sql
    df = registry.queries()[key](spark, SF)
    names = sorted(df.columns)
    got = sorted((tuple(r[c] for c in names) for r in df.collect()), key=str)
    cur = duck.execute(sql)
    cols = [c[0] for c in cur.description]
    assert sorted(cols) == names
    want = sorted((tuple(dict(zip(cols, r))[c] for c in names) for r in cur.fetchall()), key=str)
    assert got and got == want
    if "stream" in names:
        assert {r[names.index("stream")] for r in got} == {"docids", "freqs"}


def test_memoryless_books_hold_strings_of_any_length(spark):
    import random

    import numpy as np

    from intlists.operators import parse
    from intlists.operators.codebook import Book

    rng = random.Random(3)
    strings = sorted({tuple(rng.randint(1, 3) for _ in range(rng.randint(1, 7))) for _ in range(80)})
    vals = np.array([[rng.randint(1, 3) for _ in range(64)] for _ in range(5)])
    planes = parse.match_planes(vals, book := Book(8, 16, 64, strings, runs=[]))
    assert {3, 5, 6, 7} <= planes.keys()
    for m, codes in planes.items():
        for i, row in enumerate(vals.tolist()):
            for k in range(64 - m + 1):
                t = tuple(row[k : k + m])
                assert codes[i, k] == (book.first_target + strings.index(t) if t in strings else -1)


def test_memoryless_size_and_round_trip(spark, duck):
    sizes = {(r.stream, r.part): r.nbytes for r in registry.queries()["size_memoryless_dict"](spark, SF).collect()}
    assert {p for _, p in sizes} == {"full", "tail", "access", "dictionary", None} and all(v > 0 for v in sizes.values())
    got = sorted(tuple(r) for r in registry.queries()["roundtrip_memoryless_dict"](spark, SF).select("list_id", "d", "f").collect())
    assert got == sorted(duck.execute(f"select list_id, d, f from ({registry.oracle_sql()['roundtrip_memoryless_dict']})").fetchall())
    rows = registry.queries()["dict_memoryless"](spark, SF).collect()
    assert {r.len for r in rows} - {1, 2, 4, 8, 16} and {r.stream for r in rows} == {"docids", "freqs"}
