"""The opN queries that SQL can express against their SQL, on given tables and on one full of links."""

import random
import sys
from pathlib import Path

import duckdb
import numpy as np
import pytest

sys.path.insert(0, str(Path(__file__).resolve().parent.parent))
from overlapkit.llm import queries  # noqa: E402


def both(spark, folder, name, tables):
    con = duckdb.connect()
    for t in tables:
        at = f"{folder}/{t}.parquet"
        con.execute(f"create view {t} as select * from '{at + '/*.parquet' if Path(at).is_dir() else at}'")
    df = queries.QUERIES[name](spark, folder)
    names = sorted(df.columns)
    want = con.execute(f"select {', '.join(names)} from ({queries.ORACLES[name]})").fetchall()
    key = lambda rows: sorted(map(tuple, rows), key=repr)
    return key(df.select(*names).collect()), key(want)


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_same_as_sql(spark, sf, name):
    got, want = both(spark, sf, name, ("documents", "benchmark", "embeddings"))
    assert got == want


def test_vectors_full_of_links(spark, tmp_path):
    """Groups of more near copies than a list holds, chains, equal vectors, labels that part them."""
    rng = np.random.default_rng(6)
    base = rng.standard_normal((60, 24))
    x = [base, np.repeat(base[:4], 30, 0) + 0.04 * rng.standard_normal((120, 24)), base[10:30] + 0.3 * rng.standard_normal((20, 24)), base[10:30]]
    chain = [base[50]]
    for _ in range(25):
        chain.append(chain[-1] + 0.3 * rng.standard_normal(24))
    x = np.concatenate([*x, np.array(chain)])
    rows = [(i, [float(z) for z in v], int(rng.integers(0, 2)) if i % 17 else None) for i, v in enumerate(x)]
    random.Random(1).shuffle(rows)
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(f"{tmp_path}/embeddings.parquet")
    got, want = both(spark, str(tmp_path), "op1_nn_descent", ("embeddings",))
    assert got == want and sum(r[2] for r in got) > 1000
