"""Reports and SQL views over a pair of sketches."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from dedupcap.functions import bounds
from dedupcap.operators import estimate, group, sketch


class Session:
    """Group questions on cached sketches."""

    def __init__(self, vs: DataFrame, ss: DataFrame, meta: DataFrame, k: int):
        self.vs, self.ss, self.meta, self.k = vs.cache(), ss.cache(), meta.cache(), k

    @property
    def factor(self) -> float:
        return 2.0**self.k

    def volumes(self) -> DataFrame:
        return self.meta.select("system_id", "volume", "written_bytes", "n_writes")

    def report(self, level: str = "volume", members: DataFrame | None = None) -> DataFrame:
        """All capacities of volumes, of systems, or of groups (``members``: group_id, volume)."""
        if level == "volume":
            return estimate.with_savings(estimate.all_volumes(self.vs, self.ss, self.meta, self.factor))
        if level == "system":
            return estimate.all_systems(self.ss, self.meta, self.factor)
        return estimate.all_groups(sketch.merge(self.vs, members), self.ss, self.meta, members, self.factor)

    def group(self, volumes: list[str]) -> DataFrame:
        """All capacities of a set; unknown names are an error."""
        self._known(volumes)
        return self.report("group", group.members(self.vs.sparkSession, {"group": volumes}))

    def what_if(self, volumes: list[str]) -> DataFrame:
        self._known(volumes)
        g = sketch.merge(self.vs, group.members(self.vs.sparkSession, {"group": volumes}))
        return estimate.what_if(g, self.ss, self.factor)

    def progressive(self, steps: tuple[int, ...] = (1, 2, 4, 8, 16)) -> Iterator[tuple[int, DataFrame]]:
        """Wider to narrower answers: the first j of 16 hash ranges."""
        for j in steps:
            f = self.factor * 16 / j
            yield j, estimate.reclaimable(sketch.sparsify(self.vs, self.k, j), sketch.sparsify(self.ss, self.k, j), f, ["system_id", "volume"])

    def _known(self, volumes: list[str]) -> None:
        found = {r.volume for r in self.meta.where(F.col("volume").isin(volumes)).select("volume").collect()}  # as many as asked for
        if missing := set(volumes) - found:
            raise ValueError(f"unknown volumes: {sorted(missing)}")

    def register(self) -> None:
        """Views volume_sketch and system_sketch, and the table functions, for SQL users."""
        self.vs.createOrReplaceTempView("volume_sketch")
        self.ss.createOrReplaceTempView("system_sketch")
        self.vs.sparkSession.udtf.register("explode_chunks", explode_chunks)
        self.vs.sparkSession.udtf.register("capacity_interval", capacity_interval)


def sql_text(measure: str, k: int) -> str:
    """SQL over the two views for one measure of every volume."""
    c, both = "v.comp_sum / v.comp_n", "volume_sketch v JOIN system_sketch s ON v.system_id = s.system_id AND v.fp = s.fp"
    term = {"standalone": c, "reclaimable": f"CASE WHEN v.refs = s.refs THEN {c} * s.phys ELSE 0 END", "attributed": f"v.refs / s.refs * {c} * s.phys"}[measure]
    return f"SELECT v.system_id, v.volume, sum({term}) * {2**k} AS bytes FROM {both} GROUP BY v.system_id, v.volume"


@udtf(returnType="position int, content string")
class explode_chunks:
    def eval(self, text: str, size: int):
        for k in range(0, len(text or ""), size):
            yield k // size, text[k : k + size]


@udtf(returnType="lo double, hi double")
class capacity_interval:
    def eval(self, estimate: float, chunk: float, factor: float, delta: float):
        yield bounds.interval(float(estimate), float(chunk), float(factor), float(delta))
