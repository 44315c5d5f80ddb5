"""Lines of many documents beside the pairs of the others."""

from itertools import combinations

import duckdb

from quadlets.operators.extras import common_lines, shared_lines
from quadlets.queries import graphs


def test_all_pairs_are_reported(spark):
    texts = {i: "a line that sixty documents have" if i < 60 else f"a line that pairs of them have {i // 2}" for i in range(80)}
    texts[0] += "\na line that pairs of them have 31"
    df = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    lines = {}
    for i, t in texts.items():
        for x in t.split("\n"):
            lines.setdefault(x, set()).add(i)
    want = {p for d in lines.values() for p in combinations(sorted(d), 2)}
    members = {}
    for r in common_lines(df).collect():
        members.setdefault(r.line, set()).add(r.doc_id)
        assert (r.first_doc, r.docs) == (0, 60)
    pairs = {tuple(r) for r in shared_lines(df).collect()}
    assert pairs < want and pairs | {p for d in members.values() for p in combinations(sorted(d), 2)} == want


def test_oracle(spark):
    folder = "/root/testdata/sf0.01"
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{folder}/documents.parquet'")
    want = con.execute(graphs.oracle_sql()["common_line_members"]).fetchall()
    assert want and sorted(map(tuple, graphs.queries()["common_line_members"](spark, folder).collect())) == sorted(want)
