"""Stored forests for SQL users: a data source with one window's links, and a table function with its components."""

from __future__ import annotations

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class ForestSource(DataSource):
    """Options: ``path`` (a folder all machines can read), ``ts``, ``te``."""

    @classmethod
    def name(cls) -> str:
        return "cohist_forest"

    def schema(self) -> str:
        return "u long, v long, t1 int, t2 int, tau int"

    def reader(self, schema) -> "DataSourceReader":
        return _Reader(self.options)


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.path, self.ts, self.te = options["path"].removeprefix("file:"), int(options["ts"]), int(options["te"])

    def partitions(self):
        import glob

        return [_File(f) for f in sorted(glob.glob(f"{self.path}/**/*.parquet", recursive=True))] or [_File("")]

    def read(self, part):
        import pyarrow.dataset as ds

        if not part.path:
            return
        keep = (ds.field("t1") >= self.ts) & (ds.field("t2") <= self.te) & (ds.field("tau") >= self.te)
        yield from ds.dataset(part.path).to_table(columns=["u", "v", "t1", "t2", "tau"], filter=keep).to_batches()


class ComponentsFunction:
    """``SELECT * FROM historical_components('folder', ts, te)``: (v, comp) of one window. A window's forest has at most n - 1 links."""

    def eval(self, path: str, ts: int, te: int):
        import numpy as np
        import pyarrow.dataset as ds

        from cohist.operators.kernels import component_labels, dense

        keep = (ds.field("t1") >= ts) & (ds.field("t2") <= te) & (ds.field("tau") >= te)
        links = ds.dataset(path.removeprefix("file:")).to_table(columns=["u", "v"], filter=keep)
        ids, (a, b) = dense(*(np.asarray(links.column(c)) for c in ("u", "v")))
        for v, comp in zip(ids.tolist(), ids[component_labels(len(ids), a, b)].tolist()):
            yield v, comp


def register(spark) -> None:
    """Make both known to a session."""
    from pyspark.sql.functions import udtf

    spark.dataSource.register(ForestSource)
    spark.udtf.register("historical_components", udtf(ComponentsFunction, returnType="v: bigint, comp: bigint"))
