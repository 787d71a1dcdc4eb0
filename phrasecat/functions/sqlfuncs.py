"""The SQL surface: hamming, simhash_code, and the table function split_phrases."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from phrasecat.functions.textprep import LANGUAGES, stopwords


def register(spark: SparkSession) -> None:
    """hamming(a, b) is inlined by the optimiser; the others run in Arrow batches."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION hamming(a BIGINT, b BIGINT) RETURNS INT RETURN bit_count(a ^ b)")
    spark.udf.register("simhash_code", simhash_code())
    spark.udtf.register("split_phrases", split_phrases())


def simhash_code(n_bits: int = 32):
    """(hashes ARRAY<BIGINT>, weights ARRAY<BIGINT>) -> code, in one row."""
    import numpy as np

    @F.pandas_udf("bigint")
    def code(hashes: pd.Series, weights: pd.Series) -> pd.Series:
        out = []
        for h, w in zip(hashes, weights, strict=True):
            bits = (np.asarray(h, np.int64)[:, None] >> np.arange(n_bits)) & 1
            votes = ((2 * bits - 1) * np.asarray(w, np.int64)[:, None]).sum(0) if len(bits) else np.zeros(n_bits, np.int64)
            out.append(int(((votes > 0).astype(np.int64) << np.arange(n_bits)).sum()))
        return pd.Series(out, dtype="int64")

    return code


def split_phrases(languages: tuple[str, ...] = LANGUAGES):
    """text -> (pos, phrase): candidate phrases of one text as a table."""
    import re

    stops = frozenset(stopwords(languages))

    class Split:
        def eval(self, text: str) -> Iterator[tuple[int, str]]:
            run: list[str] = []
            pos = 0
            for token in [*re.findall(r"[^\W_]+|[^\w ]|_", (text or "").lower()), "."]:
                if token in stops or not token[0].isalnum():
                    if run:
                        yield pos, " ".join(run)
                        pos += 1
                    run = []
                else:
                    run.append(token)

    return F.udtf(Split, returnType="pos int, phrase string")
