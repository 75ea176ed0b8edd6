"""``spark.read.format("planted")``: planted sequences as a data source, one partition a repetition."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..synth import numpy_planted


class PlantedSource(DataSource):
    """Options: sequence (such as 121), seg_len, reps, seed, p."""

    @classmethod
    def name(cls) -> str:
        return "planted"

    def schema(self) -> str:
        return "series_id string, t bigint, label int, x array<double>"

    def reader(self, schema) -> DataSourceReader:
        return PlantedReader(dict(self.options))


class PlantedReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.sequence = tuple(int(c) for c in options.get("sequence", "121"))
        self.seg_len, self.reps, self.seed, self.p = (int(options.get(k, v)) for k, v in (("seg_len", 100), ("reps", 10), ("seed", 42), ("p", 5)))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(rep) for rep in range(self.reps)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        x, labels = numpy_planted(self.sequence, self.seg_len, partition.value, self.seed, self.p)
        name = f"{''.join(map(str, self.sequence))}/{partition.value}"
        columns = [pa.array([name] * len(x)), pa.array(range(len(x)), pa.int64()), pa.array(labels, pa.int32()), pa.array(x.tolist(), pa.list_(pa.float64()))]
        yield pa.RecordBatch.from_arrays(columns, ["series_id", "t", "label", "x"])
