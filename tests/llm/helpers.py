"""Small inputs with nulls, ties, repeated rows and clashing columns."""

from pyspark.sql.types import LongType, StringType, StructField, StructType

DOCS = StructType([StructField("doc_id", LongType()), StructField("text", StringType()), StructField("lang", StringType()), StructField("source", StringType()), StructField("n_chars", LongType()), StructField("bits", StringType()), StructField("rank", LongType()), StructField("label", StringType())])


def docs(spark, texts, ids=None):
    """documents with columns whose names clash with those that operators use inside."""
    ids = range(len(texts)) if ids is None else ids
    rows = [(i, t, None, "s", None if t is None else len(t), "x", 1, None) for i, t in zip(ids, texts)]
    return spark.createDataFrame(rows, DOCS)


def groups_of(nodes, linked):
    """Least member of each node's component, by brute force."""
    root = {n: n for n in nodes}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in linked:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}
