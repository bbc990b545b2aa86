"""A Python data source that generates the diamond chain, each diamond in a partition of its own."""

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Diamonds(DataSource):
    """spark.read.format("diamonds").option("n", 30).load()"""

    @classmethod
    def name(cls):
        return "diamonds"

    def schema(self):
        return "eid long, src long, dst long"

    def reader(self, schema):
        return DiamondReader(int(self.options.get("n", 30)))


class DiamondReader(DataSourceReader):
    def __init__(self, n: int):
        self.n = n

    def partitions(self):
        return [InputPartition(i) for i in range(self.n)]

    def read(self, partition):
        i = partition.value
        for side in (1, 2):
            yield 4 * i + 2 * side - 2, 3 * i, 3 * i + side
            yield 4 * i + 2 * side - 1, 3 * i + side, 3 * i + 3
