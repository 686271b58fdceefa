"""SQL functions over a packed model: language of a text, its segments as JSON or rows, code lengths, and the measures' formulas."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from langseg.operators import kernel


def lang_of(model: dict):
    @F.pandas_udf("string")
    def lang_of(text: pd.Series) -> pd.Series:
        return text.map(lambda t: _best(model, t)[0] if t else None)

    return lang_of


def _best(model: dict, text: str) -> tuple[str, int]:
    """The language under which a text's code is shortest, and its length in micro-bits."""
    total = kernel.Costs(model, text).sums()
    return model["langs"][int(total.argmin())], int(total.min())


def segment_json(model: dict):
    @F.pandas_udf("string")
    def segment_json(text: pd.Series, gamma: pd.Series) -> pd.Series:
        out = []
        for t, g in zip(text, gamma):
            segs = kernel.segment_texts(model, [t], [float(g)])[0][0][1] if t else []
            out.append(None if t is None else json.dumps([{"start": s, "end": e, "lang": model["langs"][l]} for s, e, l, _ in segs]))
        return pd.Series(out, dtype=object)

    return segment_json


def code_length_agg(model: dict):
    @F.pandas_udf("long")
    def code_length_agg(text: pd.Series) -> int:
        return int(sum(_best(model, t)[1] for t in text if t))

    return code_length_agg


def segments_udtf(model: dict):
    """A table function: SELECT s.* FROM texts t, LATERAL segments(t.text)."""
    from pyspark.sql.functions import udtf

    class Segments:
        def eval(self, text: str):
            if text:
                for k, (s, e, l, bits) in enumerate(kernel.segment_texts(model, [text], [16.0])[0][0][1]):
                    yield k, s, e, model["langs"][l], bits

    return udtf(Segments, returnType="seg_ix: int, start: int, end: int, lang: string, bits_mb: bigint")


def register(spark: SparkSession, model: dict) -> None:
    """lang_of(text), segment_json(text, gamma), code_length_agg(text), segments(text), overhead_mb(n, l, gamma) and f_score(p, r) for SQL."""
    spark.udf.register("lang_of", lang_of(model))
    spark.udf.register("segment_json", segment_json(model))
    spark.udf.register("code_length_agg", code_length_agg(model))
    spark.udtf.register("segments", segments_udtf(model))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION overhead_mb(n BIGINT, l INT, gamma DOUBLE) RETURNS BIGINT RETURN CAST(round(1e6 * (log2(n) + log2(l) + gamma)) AS BIGINT)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION f_score(p DOUBLE, r DOUBLE) RETURNS DOUBLE RETURN coalesce(2 * p * r / nullif(p + r, 0), 0)")
