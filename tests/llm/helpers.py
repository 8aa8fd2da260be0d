"""Small tables and a DuckDB comparison for the text operators' tests."""

import duckdb
from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType())])


def docs(spark, texts, first=0):
    return spark.createDataFrame([(first + i, t) for i, t in enumerate(texts)], DOCS)


def by_id(df, key="doc_id"):
    return {r[key]: r.asDict() for r in df.collect()}


def oracle(sql, folder, tables):
    con = duckdb.connect()
    for t in tables:
        con.execute(f"create view {t} as select * from '{folder}/{t}.parquet'")
    cur = con.execute(sql)
    names = [d[0] for d in cur.description]
    return sorted(str(sorted(zip(names, r, strict=True))) for r in cur.fetchall())


def rows(df):
    return sorted(str(sorted(zip(df.columns, tuple(r), strict=True))) for r in df.collect())
