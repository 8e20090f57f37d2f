"""SQL functions over alignment: seg_split, seg_distance, seg_align and the table function align_steps.

Forms are strings, cut into segments as `material.segment` does: a character with its marks. A null
form aligns as an empty one; seg_split of null is null.
"""

from __future__ import annotations

import pandas as pd
import regex
from pyspark.sql import SparkSession, functions as F, types as T

from copartite.functions.alignment import Aligner, Costs

#: A character and the marks on it, as material.segment cuts.
_SEGMENT = regex.compile(r"\P{M}\p{M}*")


def segments(form: str | None) -> list[str]:
    return _SEGMENT.findall(form or "")


def register(spark: SparkSession, costs: Costs | None = None) -> None:
    aligner = Aligner(costs or Costs())

    def aligned(a, b):
        return aligner.align([(segments(p), segments(q)) for p, q in zip(a, b, strict=True)])

    @F.pandas_udf(T.DoubleType())
    def seg_distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([x[0] for x in aligned(a, b)])

    @F.pandas_udf(T.StringType())
    def seg_align(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([" ".join(f"{x}:{y}" for x, y, _ in steps) for _, _, steps in aligned(a, b)])

    class AlignSteps:
        def eval(self, ref: str, var: str):
            for pos, (a, b, cost) in enumerate(aligned([ref], [var])[0][2]):
                yield pos, a, b, cost

    spark.udf.register("seg_distance", seg_distance)
    spark.udf.register("seg_align", seg_align)
    spark.udtf.register("align_steps", F.udtf(AlignSteps, returnType="pos int, ref string, var string, cost double"))
    # a function of SQL itself: no Python worker, and the optimiser sees through it
    spark.sql(r"CREATE OR REPLACE TEMPORARY FUNCTION seg_split(form STRING) RETURNS ARRAY<STRING> RETURN regexp_extract_all(form, r'(\P{M}\p{M}*)', 1)")
