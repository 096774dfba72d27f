"""User functions where built-ins do not reach: normalised keys, reservoirs, decoding of pull sequences."""

from __future__ import annotations

import random
import struct
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import SITE


def order_key_double() -> Callable[..., Column]:
    """A pandas UDF from doubles to 8-byte keys whose bytes sort as the numbers do."""

    @F.pandas_udf("binary")
    def key(values: pd.Series) -> pd.Series:
        bits = (values.to_numpy(np.float64) + 0.0).view(np.uint64)
        flipped = np.where(bits >> np.uint64(63), ~bits, bits | np.uint64(1 << 63))
        raw = flipped.astype(">u8").tobytes()
        return pd.Series([raw[i : i + 8] for i in range(0, len(raw), 8)], dtype=object)

    return key


def order_key_long(column: Column) -> Column:
    """The same for longs, in built-ins: hexadecimal digits with the sign turned."""
    return F.lpad(F.hex(column.bitwiseXOR(F.lit(-(1 << 63)))), 16, "0")


def reservoir(df: DataFrame, column: str, k: int, seed: int) -> DataFrame:
    """k values of column for each site by reservoir sampling; memory is k values."""

    def sample(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: dict[int, list] = {}
        seen: dict[int, int] = {}
        rng = random.Random(seed)
        for pdf in batches:
            for site, value in zip(pdf[SITE], pdf[column], strict=True):
                have, n = kept.setdefault(site, []), seen.get(site, 0)
                seen[site] = n + 1
                if len(have) < k:
                    have.append(value)
                elif (at := rng.randrange(n + 1)) < k:
                    have[at] = value
        yield pd.DataFrame([(s, v) for s, values in kept.items() for v in values], columns=[SITE, "value"])

    sites = df.agg(F.max(SITE)).first()[0]
    schema = f"{SITE} int, value {df.schema[column].dataType.simpleString()}"
    return df.select(SITE, column).repartitionById((sites or 0) + 1, SITE).mapInPandas(sample, schema)


@F.udtf(returnType="site int, call long")
class PullCalls:
    """The calls of one encoded stretch of a pull sequence: 16-bit site numbers, first call at the given position."""

    def eval(self, encoded: bytes, first: int):
        for i, (site,) in enumerate(struct.iter_unpack("<h", encoded)):
            yield site, first + i


def encode_calls(sequence: DataFrame) -> DataFrame:
    """(range_id, first, encoded): the sequence in stretches of 4096 calls. Sites above 32,767 are refused."""

    def pack(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("pos_in_range")
        if pdf[SITE].max() > 32_767:
            raise ValueError("site numbers pass 16 bits")
        return pd.DataFrame({"range_id": [pdf["range_id"].iloc[0]], "first": [pdf["pos_in_range"].iloc[0]], "encoded": [pdf[SITE].to_numpy("<i2").tobytes()]})

    stretch = F.floor((F.col("pos_in_range") - 1) / 4096)
    return sequence.withColumn("_s", stretch).groupBy("range_id", "_s").applyInPandas(pack, "range_id int, first long, encoded binary")
