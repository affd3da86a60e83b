"""The same rules as SQL functions: per-field and per-text helpers for users of the parser."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, StringType, StructField, StructType

from spectext.functions.fields import unescape_field
from spectext.sources.dialect import Dialect


@F.pandas_udf(StringType())
def unescape(raw: pd.Series) -> pd.Series:
    """A raw field's value by the stitched-field rule."""
    return raw.map(unescape_field, na_action="ignore")


@F.pandas_udf(ArrayType(StringType()))
def split_record(raw: pd.Series) -> pd.Series:
    """A raw record's values."""

    def split(text: str) -> list[str]:
        out, held, inside = [], [], False
        for c in text:
            inside ^= c == '"'
            if c == "," and not inside:
                out.append("".join(held))
                held = []
            else:
                held.append(c)
        return [unescape_field(f) for f in [*out, "".join(held)]]

    return raw.map(split, na_action="ignore")


@F.udtf(returnType=StructType([StructField("record_no", IntegerType()), StructField("fields", ArrayType(StringType()))]))
class SplitText:
    """Rows of a text that holds whole records of one width."""

    def eval(self, text: str, n_cols: int):
        import numpy as np

        from spectext.operators.attempt import Rules, _records
        from spectext.functions.kernel import compile_kernel

        if not text:
            return
        data = text.encode() + (b"" if text.endswith("\n") else b"\n")
        block = np.frombuffer(data, np.uint8)
        rules = Rules(Dialect(), n_cols)
        scan = compile_kernel(rules.dialect)(block, False, False)
        parsed, fault = _records(block, scan, rules, 0, 0, len(data), False)
        if fault:
            raise ValueError(f"{fault[1]} at byte {fault[0]}")
        for i, record in enumerate(zip(*(c.to_pylist() for c in parsed.columns()), strict=True)):
            yield i, list(record)


def register(spark: SparkSession) -> None:
    spark.udf.register("unescape_field", unescape)
    spark.udf.register("split_record", split_record)
    spark.udtf.register("split_text", SplitText)
