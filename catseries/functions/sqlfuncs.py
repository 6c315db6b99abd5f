"""SQL names for the frame functions, so that sketches can be asked in plain SQL."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from catseries.functions.codec import FeatureCodec


def install(spark: SparkSession, codec: FeatureCodec, name: str) -> None:
    """Registers for frames of one word: ``<name>_hamming(a, b)``, ``<name>_masked_hamming(a, b, mask)`` (mask: all bits of
    the features that count), ``<name>_state(w, feature)`` and the table function ``<name>_runs(words, max_flex)``.

    The scalar ones are SQL expressions that Spark inlines into generated code.
    """
    if codec.n_words != 1:
        raise ValueError("SQL functions take frames of one word")
    low = codec.low_masks()[0]
    parts = []
    for width, mask in sorted(low.items()):
        spread = " | ".join(["x"] + [f"shiftrightunsigned(x, {k})" for k in range(1, width)])
        parts.append(f"(({spread}) & {mask}L)")
    body = " | ".join(parts)
    hits = lambda x: f"CAST(bit_count({_over(body, x)}) AS BIGINT)"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_hamming(a BIGINT, b BIGINT) RETURNS BIGINT RETURN {hits('(a ^ b)')}")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_masked_hamming(a BIGINT, b BIGINT, mask BIGINT) RETURNS BIGINT RETURN {hits('((a ^ b) & mask)')}")
    cases = " ".join(f"WHEN '{n}' THEN shiftrightunsigned(w, {s.offset}) & {(1 << s.width) - 1}L" for n, s in codec.slots.items())
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}_state(w BIGINT, feature STRING) RETURNS BIGINT RETURN CASE feature {cases} END")
    spark.udtf.register(f"{name}_runs", _runs(codec.used[0]))


def _over(body: str, x: str) -> str:
    """``body`` with the free name x replaced; function names keep theirs."""
    return re.sub(r"\bx\b", x, body)


def _runs(used: int):
    @F.udtf(returnType="t_from: bigint, t_to: bigint, pattern: bigint, fixed: bigint, flex: bigint")
    class Runs:
        """Greedy runs of one series, given as an array of words in order."""

        def eval(self, words: list[int], max_flex: int) -> Iterator[tuple[int, int, int, int, int]]:
            from catseries.operators.envelope import cut

            x = np.array(words or [], np.int64).reshape(-1, 1)
            starts = cut(x, [used], max_flex) if len(x) else []
            for a, b in zip(starts, [*starts[1:], len(x)], strict=False):
                differs = int(np.bitwise_or.reduce((x[a:b, 0] ^ x[a, 0]) & used))
                yield int(a) + 1, int(b), int(x[a, 0]), used & ~differs, differs.bit_count()

    return Runs


def arrow_hamming(codec: FeatureCodec, subspace=None):
    """The masked Hamming distance of one-word frames as an Arrow-batched function, to cross-check the native one."""
    from catseries.operators.warp import count_hits

    low = codec.low_masks(subspace)

    @F.pandas_udf("long")
    def distance(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series(count_hits((a.to_numpy() ^ b.to_numpy())[:, None], low))

    return distance
