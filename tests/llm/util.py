import duckdb

TABLES = ("documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def oracle(sql, sf=None, **frames):
    """Rows of DuckDB's answer as sorted tuples by column name."""
    con = duckdb.connect()
    for t in TABLES:
        if t in frames:
            con.register(t, frames[t])
        elif sf:
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet/*.parquet'" if __import__("os").path.isdir(f"{sf}/{t}.parquet") else f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    got = con.execute(sql)
    names = [d[0] for d in got.description]
    return rows(names, got.fetchall())


def rows(names, values):
    order = sorted(range(len(names)), key=lambda i: names[i])
    clean = lambda v: round(v, 9) if isinstance(v, float) else v
    return sorted(names), sorted((tuple(clean(v[i]) for i in order) for v in values), key=repr)


def spark_rows(df):
    return rows(df.columns, [tuple(r) for r in df.collect()])
