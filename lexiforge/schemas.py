"""Declared schemas of the index tables."""

from pyspark.sql import types as T


def schema(**fields: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in fields.items()])


LONG, INT, STRING, DOUBLE, BINARY, BOOL = T.LongType(), T.IntegerType(), T.StringType(), T.DoubleType(), T.BinaryType(), T.BooleanType()

DOCUMENT_STORE = schema(doc_id=LONG, uri=STRING, content=STRING, lang=STRING, source=STRING, n_chars=LONG, version=LONG)
FREQ_POSTINGS = schema(term=STRING, doc_id=LONG, tf=LONG, version=LONG)
POS_POSTINGS = schema(term=STRING, doc_id=LONG, positions=T.ArrayType(INT), version=LONG)
TERM_STATS = schema(term=STRING, df=LONG, hits=LONG)
FENCE_MAP = schema(file=STRING, first_key=STRING, last_key=STRING, rows=LONG)
CELLS = schema(row_key=STRING, family=STRING, qualifier=STRING, version=LONG, value=STRING)
CHANGES = schema(op=STRING, doc_id=LONG, content=STRING, seq=LONG)


def conform(df, declared: T.StructType):
    """df with exactly the declared columns, cast; fails if one is missing."""
    return df.select(*(df[f.name].cast(f.dataType).alias(f.name) for f in declared.fields))
