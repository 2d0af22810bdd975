"""Streams of queries against a static index, and samples of streams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql.streaming import StreamingQuery

from ..operators.sampling import sample_deterministic
from ..plans.index import Index
from ..plans.query import report


def answer_stream(index: Index, queries: DataFrame, path: str, checkpoint: str) -> StreamingQuery:
    """Answer every micro-batch of rectangles and append the hits as Parquet under ``path``; runs over what is available."""

    def answer(batch: DataFrame, number: int) -> None:
        report(index, batch).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


class StreamSample:
    """A weighted sample of bounded size of all points seen: each micro-batch is thinned, merged and thinned again."""

    def __init__(self, d: int, size: int):
        self.d, self.size, self.sample = d, size, None

    def add(self, batch: DataFrame, number: int = 0) -> None:
        new = sample_deterministic(batch, self.d, self.size)
        rows = new.toArrow()
        self.sample = rows if self.sample is None else _merge(self.sample, rows, self.d, self.size)


def _merge(a, b, d: int, size: int):
    import numpy as np
    import pyarrow as pa

    from ..operators.sampling import halve_cells
    from ..operators.trees import id_hash

    both = pa.concat_tables([a, b]).combine_chunks()
    x = np.stack([both.column(f"x{k}").to_numpy() for k in range(d)], axis=1)
    keep, w = halve_cells(x, id_hash(both.column("pid").to_numpy()), both.column("w").to_numpy(), size)
    out = both.take(pa.array(keep))
    return out.set_column(out.column_names.index("w"), "w", pa.array(w, pa.float64()))
