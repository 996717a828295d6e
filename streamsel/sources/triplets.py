"""A data source for sparse text: lines of `point feature value`, one partition for each file."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class TripletReader(DataSourceReader):
    def __init__(self, options):
        self.path = options["path"]

    def partitions(self):
        import glob
        import os

        files = sorted(glob.glob(os.path.join(self.path, "*.txt"))) if os.path.isdir(self.path) else [self.path]
        return [InputPartition(f) for f in files]

    def read(self, partition):
        with open(partition.value) as lines:
            for line in lines:
                cells = line.split()
                if len(cells) == 3 and not line.startswith("#"):
                    yield int(cells[0]), int(cells[1]), float(cells[2])


class TripletSource(DataSource):
    """spark.dataSource.register(TripletSource); spark.read.format("triplets").load(path)"""

    @classmethod
    def name(cls):
        return "triplets"

    def schema(self):
        return "point_id long, feature_id int, value double"

    def reader(self, schema):
        return TripletReader(self.options)
