"""Table functions for SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="rid: bigint")
class BitPositions:
    """bit_positions(bits, chunk): the positions of a bitmap's 1-bits."""

    def eval(self, bits: bytes, chunk: int):
        for place, byte in enumerate(bits or b""):
            for bit in range(8):
                if byte >> bit & 1:
                    yield ((chunk - 1) * 32_768 + place * 8 + bit,)


@udtf(returnType="j: int, bin: int")
class QuantileLine:
    """quantile_line(counts, q): for each quantile the index of the bin that holds it."""

    def eval(self, counts: list[int], q: int):
        total, upto, j = sum(counts), 0, 0
        for number, count in enumerate(counts):
            upto += count
            while j < q and upto * q > total * j:
                yield j, number
                j += 1


@udtf(returnType="num: int, den: int, rows: bigint, mean: double, variance: double")
class PredictError:
    """predict_error(counts, reps, nums, den): size, mean and variance of samples at several rates."""

    def eval(self, counts: list[int], reps: list[float], nums: list[int], den: int):
        for num in nums:
            before = rows = 0
            taken = []
            for count in counts:
                upto = before + count
                taken.append((2 * upto * num + den) // (2 * den) - (2 * before * num + den) // (2 * den))
                before = upto
            rows = sum(taken)
            if rows:
                mean = sum(t * r for t, r in zip(taken, reps, strict=True)) / rows
                yield num, den, rows, mean, sum(t * (r - mean) ** 2 for t, r in zip(taken, reps, strict=True)) / rows


def register(spark: SparkSession) -> None:
    from pyspark import cloudpickle

    import binstrata.functions.udtfs as module

    cloudpickle.register_pickle_by_value(module)
    spark.udtf.register("bit_positions", BitPositions)
    spark.udtf.register("quantile_line", QuantileLine)
    spark.udtf.register("predict_error", PredictError)
