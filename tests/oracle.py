"""Side-by-side run of a registered query and its SQL."""

import duckdb

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def agree(spark, name, query, sql, sf_dir):
    c = duckdb.connect()
    c.sql("SET TimeZone='UTC'")
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    df = query(spark, sf_dir)
    cols = sorted(df.columns)
    key = lambda row: tuple((v is None, str(v)) for v in row)
    got = sorted(map(tuple, df.select(cols).collect()), key=key)
    want = sorted(c.sql(f"SELECT {', '.join(cols)} FROM ({sql})").fetchall(), key=key)
    assert got == want, (name, len(got), len(want))
