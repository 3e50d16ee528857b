"""Queries over all rows, held against their SQL without its modulo conditions."""

import re

import pytest

duckdb = pytest.importorskip("duckdb")


def whole(name, d):
    """Rows of a registered query's SQL over all rows: conditions on ids modulo a number are left out here."""
    import __spark_entry__ as e

    sql, n = re.subn(r" WHERE (\w+\.)?\w+ % (10|50) = 0", "", e.oracle_sql()[name])
    assert n or "%" not in sql
    con = duckdb.connect()
    for t in ("documents", "benchmark", "orders"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{d}/{t}.parquet'")
    return con.execute(sql).fetchall()


def rows(found):
    return sorted(repr([round(x, 4) if isinstance(x, float) else x for x in r]) for r in found)


@pytest.mark.parametrize("name", ["w_norm_precision", "auroc", "aupr", "map_at_10", "prf"])
def test_measures_take_all_documents_as_targets(spark, sf, name):
    import __spark_entry__ as e

    assert rows(e.queries()[name](spark, sf).collect()) == rows(whole(name, sf))


def test_table_function_takes_all_orders(spark, sf):
    import __spark_entry__ as e

    assert rows(e.queries()["udtf_prefixes"](spark, sf).collect()) == rows(whole("udtf_prefixes", sf))


def test_tracelet_query_aligns_all_pairs(spark, sf):
    import __spark_entry__ as e

    sql, n = re.subn(r"substr\(t.code, 1, 2\) = substr\(s.code, 1, 2\)\s+AND ", "", e.oracle_sql()["bl_tracelet"])
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    assert n or "substr(t.code" not in sql
    assert rows(e.queries()["bl_tracelet"](spark, sf).collect()) == rows(con.execute(sql).fetchall())


def edit_distance(x, y):
    last = list(range(len(y) + 1))
    for i, a in enumerate(x, 1):
        new = [i]
        for j, b in enumerate(y, 1):
            new.append(min(last[j] + 1, new[-1] + 1, last[j - 1] + (a != b)))
        last = new
    return last[-1]


def test_tracelets_align_wherever_they_differ(spark, monkeypatch):
    import random

    from clonegraph.operators import baselines

    r = random.Random(4)
    codes = ["a//", "//", "ab/c/d", "xb/c/d"]
    for _ in range(12):
        base = "".join(r.choice("0123456789abcdef") for _ in range(r.randrange(8, 40)))
        for _ in range(6):
            c = list(base)
            for _ in range(r.randrange(0, 1 + len(c) // 4)):
                i, what = r.randrange(len(c)), r.randrange(3)
                c[i : i + (what != 1)] = [] if what == 0 else [r.choice("0123456789abcdef")]
            codes.append("".join(c))
        codes.append(("f" if base[0] != "f" else "0") + base[1:])  # the first letter differs
    pairs = [(i // 3, c) for i, c in enumerate(codes)]
    table = spark.createDataFrame(pairs, "fn_id long, code string")
    monkeypatch.setattr(baselines, "tracelets", lambda g: table)
    got = {(x["ft"], x["fs"]): x["score"] for x in baselines.tracelet(None, None).collect()}
    own, want = {}, {}
    for i, c in pairs:
        own.setdefault(i, set()).add(c)
    for t, xs in own.items():
        for f, ys in own.items():
            n = sum(any(1 - edit_distance(x, y) / max(len(x), len(y)) >= 0.8 for y in ys) for x in xs)
            if n:
                want[t, f] = round(n / len(xs), 6)
    assert got == want
