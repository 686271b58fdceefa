"""Packed models: trained once from kilobytes per language, broadcast, saved and loaded."""

from __future__ import annotations

import json
from functools import lru_cache

from pyspark.sql import DataFrame, SparkSession

from langseg.operators import kernel


class Packed(dict):
    """A packed model that travels as its samples, kilobytes for each language, and is packed again where it arrives."""

    def __reduce__(self):
        return _again, (self["coder"], tuple(self["langs"]), tuple(self["samples"]), json.dumps(self["params"], sort_keys=True))


@lru_cache(8)
def _again(coder: str, langs: tuple[str, ...], samples: tuple[str, ...], params: str) -> Packed:
    return pack(dict(zip(langs, samples)), coder, **json.loads(params))


def pack(samples: dict[str, str], coder: str = "ppm", alphabet: int | None = None, max_context: int = 5, escape: str = "C", longest: int = 16) -> Packed:
    """The model of one training text per language."""
    langs = sorted(samples)
    if coder == "mms":
        return Packed(kernel.pack_mms(langs, samples, longest))
    return Packed(kernel.pack_ppm(langs, samples, alphabet or len({c for s in samples.values() for c in s}) + 1, max_context, escape))


def pack_folds(train: DataFrame, coder: str = "ppm", alphabet: int | None = None, lang: str = "lang", **options) -> dict[int, dict]:
    """A model for each held-out fold. The training texts, a few kilobytes for each language and fold, come to the driver."""
    by: dict[int, dict[str, str]] = {}
    for r in train.select("fold", lang, "text").collect():
        by.setdefault(r[0], {})[r[1]] = r[2]
    return {f: pack(by[f], coder, alphabet, **options) for f in sorted(by)}


def save(spark: SparkSession, models: dict[int, dict], path: str, version: str = "1") -> None:
    """One row per fold and language: coder, version, parameters and the sample, from which load() packs the same tables again."""
    rows = [(f, m["coder"], version, lang, json.dumps(m["params"]), sample) for f, m in models.items() for lang, sample in zip(m["langs"], m["samples"])]
    spark.createDataFrame(rows, "fold int, coder string, version string, lang string, params string, sample string").coalesce(1).write.mode("overwrite").partitionBy("coder").parquet(path)


def version(spark: SparkSession, path: str, coder: str) -> str | None:
    """The version of the models stored at path."""
    r = spark.read.schema("version string, coder string").parquet(path).filter(f"coder = '{coder}'").agg({"version": "max"}).first()
    return r[0]


def load(spark: SparkSession, path: str, coder: str) -> dict[int, dict]:
    """Models that save() wrote: kilobytes for each language and fold."""
    by: dict[int, tuple[dict[str, str], dict]] = {}
    for r in spark.read.schema("fold int, version string, lang string, params string, sample string, coder string").parquet(path).filter(f"coder = '{coder}'").collect():
        by.setdefault(r["fold"], ({}, json.loads(r["params"])))[0][r["lang"]] = r["sample"]
    return {f: pack(by[f][0], coder, **by[f][1]) for f in sorted(by)}
