"""Column contracts of the engine's stages."""

from pyspark.sql import types as T

CELLS = T.StructType(
    [
        T.StructField("seq", T.LongType()),
        T.StructField("pid", T.IntegerType()),
        T.StructField("e", T.IntegerType()),
        T.StructField("item", T.StringType()),
        T.StructField("u", T.LongType()),
    ]
)
MATRIX = T.StructType([*CELLS.fields, T.StructField("ru", T.LongType())])
LOCAL = T.StructType(
    [T.StructField("pattern", T.StringType()), T.StructField("pid", T.IntegerType()), T.StructField("su", T.LongType())]
)
#: A local row with kind 'pattern', or a counter of the kernel with kind 'counter' and its name in ``pattern``.
MINED = T.StructType([T.StructField("kind", T.StringType()), *LOCAL.fields])


def validate_schema(df, expected: T.StructType) -> None:
    """Raise when a column of ``expected`` is missing or has another type; extra columns are allowed."""
    have = {f.name: f.dataType for f in df.schema.fields}
    for f in expected.fields:
        if have.get(f.name) != f.dataType:
            raise TypeError(f"column {f.name}: expected {f.dataType.simpleString()}, got {have.get(f.name)}")
