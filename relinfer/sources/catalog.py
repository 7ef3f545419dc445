"""A catalog of models: edge tables and their descriptions under one folder, by name and version."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.models import Model
from ..plans.spec import ModelSpec, edge_count, param_count
from .edges import ModelTable, check_edges, to_edges


class ModelCatalog:
    """Models in <root>/<name>/v<version>: `edges` (Parquet, sorted by node so that a layer's range prunes row groups) and `meta` (one row)."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    def _fs(self, path: str):
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return p, p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())

    def _names(self, path: str) -> list[str]:
        p, fs = self._fs(path)
        return sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []

    def versions(self, name: str) -> list[int]:
        return sorted(int(v[1:]) for v in self._names(f"{self.root}/{name}") if v.startswith("v"))

    def register(self, name: str, model: Model) -> int:
        """Writes a new version, after a check of its edges; returns its number."""
        model.validate()
        version = max(self.versions(name), default=0) + 1
        path = f"{self.root}/{name}/v{version}"
        edges = to_edges(self.spark, model)
        if bad := check_edges(edges, model.spec):
            raise ValueError("; ".join(bad))
        edges.coalesce(1).sortWithinPartitions("node", "node_in").write.parquet(f"{path}/edges")
        meta = [(name, version, model.spec.to_json(), edge_count(model.spec), param_count(model.spec), param_count(model.spec, True))]
        self.spark.createDataFrame(meta, "name string, version int, spec string, edges long, weights long, scalars long").coalesce(1).write.parquet(f"{path}/meta")
        return version

    def get(self, name: str, version: int | None = None) -> ModelTable:
        have = self.versions(name)
        if not have:
            raise KeyError(f"no model named {name!r}")
        path = f"{self.root}/{name}/v{version or have[-1]}"
        spec = self.spark.read.parquet(f"{path}/meta").select("spec").first()["spec"]
        return ModelTable(ModelSpec.from_json(spec), self.spark.read.parquet(f"{path}/edges"))

    def describe(self, name: str) -> DataFrame:
        """One row a version, with the description's facts as a map."""
        return self.spark.read.parquet(*[f"{self.root}/{name}/v{v}/meta" for v in self.versions(name)]).select(
            "name", "version", F.create_map(F.lit("edges"), "edges", F.lit("weights"), "weights", F.lit("scalars"), "scalars").alias("facts"), "spec"
        )

    def list(self) -> list[tuple[str, int]]:
        return [(n, v) for n in self._names(self.root) for v in self.versions(n)]

    def validate(self, name: str, version: int | None = None) -> list[str]:
        t = self.get(name, version)
        return check_edges(t.edges, t.spec)

    def drop(self, name: str, version: int | None = None) -> None:
        p, fs = self._fs(f"{self.root}/{name}" + (f"/v{version}" if version else ""))
        fs.delete(p, True)
