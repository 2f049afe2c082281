"""A data source of the random objects of a scheme, for inspection in SQL: one row an entry."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class RandomObjects(DataSource):
    """spark.read.format("vecbucket_params").option("dim", 64).option("seed", 7).load(): signs, diagonal and permutation."""

    @classmethod
    def name(cls) -> str:
        return "vecbucket_params"

    def schema(self) -> str:
        return "object string, position int, value double"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("dim", 64)), int(self.options.get("seed", 7)))


class _Reader(DataSourceReader):
    def __init__(self, dim: int, seed: int):
        self.dim, self.seed = dim, seed

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(x) for x in ("signs", "diagonal", "permutation")]

    def read(self, partition: InputPartition):
        from vecbucket.functions import randomness as rnd

        make = {"signs": rnd.random_signs, "diagonal": rnd.gaussian_diagonal, "permutation": rnd.random_permutation}[partition.value]
        for i, x in enumerate(make(self.seed, self.dim)):
            yield partition.value, i, float(x)
