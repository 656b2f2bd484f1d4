"""Versioned views on shared files.

A version is a manifest (JSON) that names the Parquet files of every slice. An install writes new
files for the slices that change, refers to the old files of the others, and commits by renaming its manifest into place:
readers keep the version that they opened, and the rename is the only moment at which they could wait.
A writer that finds its version taken fails. Files that no kept version names are removed by vacuum.

"sliced" views are cut by a hash of their key; a delta's distinct slice ids (no more than there are slices) say
what to read and write. "bucketed" views are catalog tables bucketed and sorted by their key, so that
merging a delta bucketed alike moves no row; every install rewrites them. Signed layers can be laid on a
sliced view at the cost of the delta alone; readers merge them until compaction.
"""

from __future__ import annotations

import json
import time
from collections.abc import Mapping, Sequence
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.matching import DUP, SGN, slice_of, visible
from ..operators.bag import net, signed, to_copies
from ..plans import install as plans
from ..plans import summary
from ..plans.delta import DeltaPair
from ..plans.spec import ViewSpec


#: Rows of a slice, and the fewest slices, where a view's creator names no number.
SLICE_ROWS, FEWEST = 4_000_000, 16


class Conflict(RuntimeError):
    """Another writer has committed the version first."""


@dataclass
class Manifest:
    version: int
    schema: str
    kind: str
    slices: int
    key: list[str]
    files: dict[str, str] = field(default_factory=dict)  # slice -> folder
    rows: dict[str, int] = field(default_factory=dict)
    bytes: dict[str, int] = field(default_factory=dict)
    layers: list[str] = field(default_factory=list)
    merged: dict[str, int] = field(default_factory=dict)  # slice -> how many of the layers, from the first, its file holds already
    epoch: int = -1
    table: str | None = None


@dataclass
class InstallReport:
    """What an install did. Only commit_s is time in which a reader could wait; extra_bytes are what old and new versions take together
    beyond the old. rows_read counts rows of the stored view, base_rows those of inputs, delta_rows those of the delta that is
    installed or summed up. delete_s and insert_s are parts of install_s where the kinds were installed apart."""

    version: int
    plan: str = ""
    compute_s: float = 0.0
    install_s: float = 0.0
    commit_s: float = 0.0
    rows_read: int = 0
    rows_written: int = 0
    slices_touched: int = 0
    extra_bytes: int = 0
    skipped: bool = False
    base_rows: int = 0
    delta_rows: int = 0
    delete_s: float = 0.0
    insert_s: float = 0.0


class Store:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self.jvm = spark.sparkContext._jvm
        path = self.jvm.org.apache.hadoop.fs.Path(self.root)
        self.fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    # Files.

    def _path(self, *parts: str):
        return self.jvm.org.apache.hadoop.fs.Path("/".join((self.root, *parts)))

    def _write(self, target, text: str) -> None:
        """A small file, whole or not at all; fails if it is there."""
        if self.fs.exists(target):
            raise Conflict(f"{target} is there already")
        tmp = self.jvm.org.apache.hadoop.fs.Path(f"{target}.{time.time_ns()}.tmp")
        out = self.fs.create(tmp, True)
        out.write(bytearray(text.encode()))
        out.close()
        if not self.fs.rename(tmp, target):
            self.fs.delete(tmp, False)
            raise Conflict(f"{target} is there already")

    def _read(self, target) -> str:
        stream = self.fs.open(target)
        try:
            return self.jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def _numbers(self, *parts: str) -> list[int]:
        folder = self._path(*parts)
        if not self.fs.exists(folder):
            return []
        return sorted(int(n[:-5]) for s in self.fs.listStatus(folder) if (n := s.getPath().getName()).endswith(".json"))

    def _size(self, folder: str) -> int:
        return self.fs.getContentSummary(self.jvm.org.apache.hadoop.fs.Path(folder)).getLength()

    # Versions.

    def versions(self, name: str) -> list[int]:
        return self._numbers(name, "manifest")

    def manifest(self, name: str, version: int | None = None) -> Manifest:
        version = self.versions(name)[-1] if version is None else version
        return Manifest(**json.loads(self._read(self._path(name, "manifest", f"{version}.json"))))

    def _commit(self, name: str, m: Manifest) -> float:
        began = time.perf_counter()
        self.fs.mkdirs(self._path(name, "manifest"))
        self._write(self._path(name, "manifest", f"{m.version}.json"), json.dumps(asdict(m)))
        return time.perf_counter() - began

    def _put(self, name: str, version: int, df: DataFrame, m: Manifest, touched: int | None = None) -> None:
        """Write the rows, which belong to some slices (`touched` of them), and name them in the manifest."""
        folder = f"{self.root}/{name}/data/v{version}-{time.time_ns()}"
        df.withColumn("__slice", slice_of(m.key, m.slices)).repartition(touched or m.slices, "__slice").write.partitionBy("__slice").parquet(folder)
        schema = T.StructType([*df.schema.fields, T.StructField("__slice", T.IntegerType())])
        for r in self.spark.read.schema(schema).parquet(folder).groupBy("__slice").count().collect():
            i = str(r["__slice"])
            m.files[i], m.rows[i] = f"{folder}/__slice={i}", r["count"]
            m.bytes[i] = self._size(m.files[i])

    def create(self, name: str, df: DataFrame, key: Sequence[str] | None = None, layout: str = "sliced", slices: int | None = None, epoch: int = -1) -> InstallReport:
        """Version 0 of a view. Without a number of slices there are as many as hold SLICE_ROWS each, and FEWEST at least."""
        slices = slices or max(FEWEST, -(-df.count() // SLICE_ROWS))
        return self.replace(name, df, key, layout, slices, epoch, version=0)

    def _next(self, name: str, old: Manifest, since: int | None) -> int:
        """The number of the next version: behind the version built on, or behind all if that was named."""
        return old.version + 1 if since is None else self.versions(name)[-1] + 1

    def replace(self, name: str, df: DataFrame, key=None, layout: str | None = None, slices: int | None = None, epoch: int | None = None, version: int | None = None, since: int | None = None) -> InstallReport:
        """A whole new version beside the old: readers of the old never wait, and both take space until vacuum."""
        old = None if version == 0 else self.manifest(name, since)
        m = Manifest(
            version=0 if old is None else self._next(name, old, since),
            schema=df.schema.json(),
            kind=layout or (old.kind if old else "sliced"),
            slices=slices or (old.slices if old else 16),
            key=list(key or (old.key if old else visible(df.columns))),
            epoch=epoch if epoch is not None else (old.epoch if old else -1),
        )
        began = time.perf_counter()
        if m.kind == "bucketed":
            m.table = f"vk_{abs(hash(self.root)) % 10**8}_{name}_v{m.version}"
            folder = f"{self.root}/{name}/data/v{m.version}-{time.time_ns()}"
            df.write.bucketBy(m.slices, m.key[0], *m.key[1:]).sortBy(m.key[0], *m.key[1:]).option("path", folder).mode("overwrite").saveAsTable(m.table)
            m.files["all"], m.rows["all"], m.bytes["all"] = folder, self.spark.table(m.table).count(), self._size(folder)
        else:
            self._put(name, m.version, df, m)
        written = time.perf_counter() - began
        report = InstallReport(m.version, "scan", install_s=written, rows_written=sum(m.rows.values()), slices_touched=m.slices, extra_bytes=sum(m.bytes.values()))
        report.commit_s = self._commit(name, m)
        return report

    def read(self, name: str, version: int | None = None, slices: Sequence[int] | None = None) -> DataFrame:
        """The rows of a version, or of some of its slices; layers merged in."""
        m = self.manifest(name, version)
        schema = T.StructType.fromJson(json.loads(m.schema))
        if m.kind == "bucketed":
            if not self.spark.catalog.tableExists(m.table):  # a new session: name the files again
                columns = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema)
                by = ", ".join(f"`{k}`" for k in m.key)
                self.spark.sql(f"CREATE TABLE {m.table} ({columns}) USING parquet CLUSTERED BY ({by}) SORTED BY ({by}) INTO {m.slices} BUCKETS LOCATION '{m.files['all']}'")
            return self.spark.table(m.table)
        wanted = [f for i, f in sorted(m.files.items()) if slices is None or int(i) in set(slices)]
        rows = self.spark.read.schema(schema).parquet(*wanted) if wanted else self.spark.createDataFrame([], schema)
        due: dict[tuple[int, ...], list[str]] = {}
        for n, folder in enumerate(m.layers):
            ids = tuple(i for i in range(m.slices) if m.merged.get(str(i), 0) <= n and (slices is None or i in set(slices)))
            if ids:
                due.setdefault(ids, []).append(folder)
        if not due:
            return rows
        form = "cnt" if DUP in rows.columns else "dup"
        every = signed(None, rows, form)
        for ids, folders in due.items():
            layers = self.spark.read.schema(T.StructType([*[f for f in schema if f.name != DUP], T.StructField(SGN, T.LongType())])).parquet(*folders)
            every = every.unionByName(layers if len(ids) == m.slices else layers.where(slice_of(m.key, m.slices).isin(*ids)))
        merged = net(every).where(F.col(SGN) > 0).withColumnRenamed(SGN, DUP)
        return (merged if form == "cnt" else to_copies(merged)).select(*rows.columns)

    def rows_by_slice(self, name: str, *deltas: DataFrame) -> dict[int, int]:
        """How many of the deltas' rows belong to each slice that they touch: no more numbers than the view has slices."""
        m = self.manifest(name)
        ids = [d.select(slice_of(m.key, m.slices).alias("s")) for d in deltas]
        every = ids[0]
        for d in ids[1:]:
            every = every.union(d)
        return {r["s"]: r["n"] for r in every.groupBy("s").agg(F.count(F.lit(1)).alias("n")).orderBy("s").collect()}

    def slices_of(self, name: str, *deltas: DataFrame) -> list[int]:
        """The distinct slices of the deltas' rows."""
        return sorted(self.rows_by_slice(name, *deltas))

    # Installs.

    def install(self, name: str, delta: DeltaPair, how: str = "setwise", match_on: Sequence[str] | None = None, plan: str = "auto", strict: bool = False, epoch: int | None = None, since: int | None = None) -> InstallReport:
        """Deletions, then insertions, in a sliced view. plan: "delta" reads and writes touched slices only, "scan" all, "auto" chooses.

        A delta of an epoch that is committed already changes nothing. since: the version to build on, if not the last."""
        old = self.manifest(name, since)
        if epoch is not None and epoch <= self.manifest(name).epoch:
            return InstallReport(self.versions(name)[-1], "none", skipped=True)
        if old.kind != "sliced":
            raise ValueError(f"{name} is {old.kind}: use replace()")
        if match_on and not set(old.key) <= set(match_on):
            raise ValueError(f"{name} is sliced by {old.key}: rows cannot be matched on {list(match_on)} alone")
        began = time.perf_counter()
        rows = self.rows_by_slice(name, delta.deletes, delta.inserts)
        own, plan = self._slices_to_do(old, rows, plan)
        computed = time.perf_counter() - began
        before = self.read(name, old.version, own)
        after = plans.install(before, delta, how, match_on, strict)
        report = self._swap(name, old, own, after.select(*before.columns), plan, epoch, computed, since)
        report.delta_rows = sum(rows.values())
        return report

    def _slices_to_do(self, old: Manifest, rows: dict[int, int], plan: str) -> tuple[list[int], str]:
        if plan == "auto":
            plan = plans.choose_plan(len(rows), old.slices, sum(rows.values()), sum(old.rows.values()))
        return sorted(rows) if plan == "delta" else list(range(old.slices)), plan

    def install_apart(self, name: str, delta: DeltaPair, how: str = "setwise", match_on: Sequence[str] | None = None, plan: str = "auto", since: int | None = None) -> InstallReport:
        """The deletions as one version and the insertions as the next, so that either kind's time is known."""
        none = lambda df: df.limit(0)
        gone = self.install(name, DeltaPair(delta.deletes, none(delta.inserts), delta.form), how, match_on, plan, since=since)
        come = self.install(name, DeltaPair(none(delta.deletes), delta.inserts, delta.form), how, match_on, plan)
        parts = {f: getattr(gone, f) + getattr(come, f) for f in ("compute_s", "install_s", "commit_s", "rows_read", "rows_written", "slices_touched", "extra_bytes", "delta_rows")}
        return InstallReport(come.version, come.plan, delete_s=gone.install_s, insert_s=come.install_s, **parts)

    def install_rows(self, spec: ViewSpec, change: DeltaPair, epoch: int | None = None, plan: str = "auto", since: int | None = None) -> InstallReport:
        """The change of the stored rows of an aggregate view, out by key and in, in the slices that it touches."""
        old = self.manifest(spec.name, since)
        if epoch is not None and epoch <= self.manifest(spec.name).epoch:
            return InstallReport(self.versions(spec.name)[-1], "none", skipped=True)
        began = time.perf_counter()
        if not spec.group_keys or old.kind != "sliced":
            before = self.read(spec.name, old.version)  # without keys the one row is told by its values, and stays if nothing changed
            after = summary.install_batch(spec, before, change) if spec.group_keys else plans.append(plans.bag_delete(before, change.deletes), change.inserts)
            return self.replace(spec.name, after, epoch=epoch, since=since)
        rows = self.rows_by_slice(spec.name, change.deletes, change.inserts)
        own, plan = self._slices_to_do(old, rows, plan)
        before = self.read(spec.name, old.version, own)
        after = summary.install_batch(spec, before, change)
        report = self._swap(spec.name, old, own, after.select(*before.columns), plan, epoch, time.perf_counter() - began, since)
        report.delta_rows = sum(rows.values())
        return report

    def recompute(self, spec: ViewSpec, inputs: Mapping[str, DataFrame], epoch: int | None = None, since: int | None = None) -> InstallReport:
        """The whole view anew from its inputs in their new state: the baseline. Counts the inputs' rows, outside its time."""
        read = sum(df.count() for df in inputs.values())
        report = self.replace(spec.name, summary.recompute(spec, inputs), epoch=epoch, since=since)
        report.base_rows = read
        return report

    def _swap(self, name: str, old: Manifest, own: Sequence[int], after: DataFrame, plan: str, epoch: int | None, computed: float = 0.0, since: int | None = None) -> InstallReport:
        began = time.perf_counter()
        kept = {i for i in old.files if int(i) not in set(own)}
        m = Manifest(self._next(name, old, since), old.schema, old.kind, old.slices, old.key, epoch=old.epoch if epoch is None else epoch)
        # The slices that stay as they are keep their layers; the others were read with theirs merged in.
        m.merged = {str(i): len(old.layers) if i in set(own) else old.merged.get(str(i), 0) for i in range(old.slices)} if old.layers else {}
        if old.layers and min(m.merged.values()) < len(old.layers):
            m.layers = old.layers
        else:
            m.merged = {}
        if own:
            self._put(name, m.version, after, m, len(own))
        written, size = sum(m.rows.values()), sum(m.bytes.values())
        for part in ("files", "rows", "bytes"):
            getattr(m, part).update({i: v for i, v in getattr(old, part).items() if i in kept})
        report = InstallReport(m.version, plan, computed, time.perf_counter() - began, rows_read=sum(n for i, n in old.rows.items() if i not in kept), rows_written=written, slices_touched=len(own), extra_bytes=size)
        report.commit_s = self._commit(name, m)
        return report

    def install_summary(self, spec: ViewSpec, rows: DataFrame, how: str = "batch", epoch: int | None = None, plan: str = "auto", since: int | None = None, counted: bool = False) -> tuple[InstallReport, DeltaPair | None]:
        """Compute a summary delta from signed rows and install it; "batch" also gives the change of the stored rows.

        The summary delta, and the batch's change, are written before the install, so that its time is not the computing's. counted: report the rows that were summed up, which are counted behind the install."""
        old = self.manifest(spec.name, since)
        if epoch is not None and epoch <= self.manifest(spec.name).epoch:
            return InstallReport(self.versions(spec.name)[-1], "none", skipped=True), None
        began = time.perf_counter()
        sd = self.staged(spec.name, summary.summary_delta(spec, rows))
        if how == "overwrite" or not spec.group_keys or old.kind == "bucketed":
            after = summary.overwrite_merge(spec, self.read(spec.name, old.version), sd)
            computed = time.perf_counter() - began
            report = self.replace(spec.name, after, epoch=old.epoch if epoch is None else epoch, since=since)
            report.compute_s, report.rows_read, report.delta_rows = computed, sum(old.rows.values()), rows.count() if counted else 0
            return report, None
        own, plan = self._slices_to_do(old, self.rows_by_slice(spec.name, sd), plan)
        before = self.read(spec.name, old.version, own)
        change = None
        if how == "batch":
            made = summary.batch_deltas(spec, before, sd)
            change = DeltaPair(self.staged(spec.name, made.deletes), self.staged(spec.name, made.inserts))
            after = summary.install_batch(spec, before, change)
        else:
            after = summary.install_tuplewise(spec, before, sd, old.slices)
        report = self._swap(spec.name, old, own, after.select(*before.columns), plan, epoch, time.perf_counter() - began, since)
        report.delta_rows = rows.count() if counted else 0
        return report, change

    def staged(self, name: str, df: DataFrame) -> DataFrame:
        """A delta written once, as it is read several times; vacuum removes it."""
        folder = f"{self.root}/{name}/staged/{time.time_ns()}"
        df.write.parquet(folder)
        return self.spark.read.schema(df.schema).parquet(folder)

    def install_layer(self, name: str, delta: DeltaPair, epoch: int | None = None) -> InstallReport:
        """Lay the signed delta on the view and leave merging to readers: costs the delta alone."""
        old = self.manifest(name)
        if epoch is not None and epoch <= old.epoch:
            return InstallReport(old.version, "none", skipped=True)
        began = time.perf_counter()
        folder = f"{self.root}/{name}/layers/{time.time_ns()}"
        change = net(delta.signed())
        change.write.parquet(folder)
        m = Manifest(**{**asdict(old), "version": old.version + 1, "layers": [*old.layers, folder], "epoch": old.epoch if epoch is None else epoch})
        report = InstallReport(m.version, "layer", install_s=time.perf_counter() - began, extra_bytes=self._size(folder))
        report.commit_s = self._commit(name, m)
        return report

    def compact(self, name: str) -> InstallReport:
        """Merge the layers into the slices."""
        old = self.manifest(name)
        return self._swap(name, old, list(range(old.slices)), self.read(name), "scan", None)

    # Housekeeping.

    def describe(self, name: str, version: int | None = None) -> DataFrame:
        """The slices of a version: slice, folder, n_rows, n_bytes."""
        m = self.manifest(name, version)
        rows = [(i, f, m.rows.get(i, 0), m.bytes.get(i, 0)) for i, f in sorted(m.files.items())]
        return self.spark.createDataFrame(rows, "slice string, folder string, n_rows long, n_bytes long")

    def storage_cost(self, name: str, version: int | None = None) -> dict[str, int]:
        """Rows and bytes from the manifest alone, and bytes of the layers laid on the version."""
        m = self.manifest(name, version)
        return {"rows": sum(m.rows.values()), "bytes": sum(m.bytes.values()), "layer_bytes": sum(map(self._size, m.layers))}

    def analyze(self, name: str) -> None:
        """Optimizer statistics of a bucketed view; outside every timer."""
        m = self.manifest(name)
        if m.table:
            self.read(name)
            self.spark.sql(f"ANALYZE TABLE {m.table} COMPUTE STATISTICS FOR ALL COLUMNS")

    def vacuum(self, name: str, keep: int = 2) -> int:
        """Remove manifests but the last `keep`, and every file that none of those names. Only when no install is running."""
        versions = self.versions(name)
        gone, left = versions[:-keep] if keep else versions, versions[-keep:]
        named = {f for v in left for m in [self.manifest(name, v)] for f in [*m.files.values(), *m.layers]}
        for v in gone:
            self.fs.delete(self._path(name, "manifest", f"{v}.json"), False)
        removed = 0
        for part in ("data", "layers", "staged"):
            folder = self._path(name, part)
            for s in self.fs.listStatus(folder) if self.fs.exists(folder) else []:
                own = s.getPath().toUri().getPath()
                if not any(n.split("://")[-1].removeprefix("file:").startswith(own) for n in named):
                    self.fs.delete(s.getPath(), True)
                    removed += 1
        return removed

    # Graphs: one small file names the version of every view, so that readers see all old or all new.

    def commit_graph(self, versions: dict[str, int], epoch: int | None = None) -> int:
        self.fs.mkdirs(self._path("_graph"))
        n = (self._numbers("_graph") or [-1])[-1] + 1
        self._write(self._path("_graph", f"{n}.json"), json.dumps({"versions": versions, "epoch": epoch}))
        return n

    def _graph_file(self, n: int | None) -> dict:
        numbers = self._numbers("_graph")
        return json.loads(self._read(self._path("_graph", f"{numbers[-1] if n is None else n}.json"))) if numbers else {}

    def graph(self, n: int | None = None) -> dict[str, int]:
        """The version of every view in a graph commit, the last if none is named."""
        return self._graph_file(n).get("versions", {})

    def graph_epoch(self, n: int | None = None) -> int | None:
        return self._graph_file(n).get("epoch")
