"""Writing a layout and reading through it.

One directory a partition (``part_id=...``) below ``data/``, and below
``batches/`` what was appended; the manifest with regions, sizes and fine boxes
lies beside it as Parquet, the tree as JSON, in versions.  The one big shuffle of
a build is the write; partitions much larger than the others (remainders) are
salted over several tasks first.
"""

from __future__ import annotations

import json
import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, StructType

from ..domain import Domain, encoded
from ..geometry import Box, Region
from ..operators.copies import rows_of_copies
from ..operators.copies import write as write_copies
from ..operators.router import part_filter, plan
from ..operators.rows import assign
from ..plans.tree import Copy, Layout, Node, Split, Tree
from .predicate import to_boxes

_BOX = "struct<lo: array<double>, hi: array<double>>"
MANIFEST = f"part_id int, kind string, lo array<double>, hi array<double>, holes array<{_BOX}>, fine array<{_BOX}>, rows bigint, bytes bigint, files array<string>"
SALT_ROWS = 4_000_000


def manifest(spark: SparkSession, layout: Layout, files: dict[int, list[str]] | None = None) -> DataFrame:
    """One row a partition and copy; regions half-open, copies closed as boxes."""
    side = lambda b: {"lo": b.lo.tolist(), "hi": b.hi.tolist()}
    rows = []
    for i, (region, n) in enumerate(zip(layout.regions, layout.rows, strict=True)):
        fine = [] if layout.fine is None else [{"lo": a.tolist(), "hi": b.tolist()} for a, b in zip(*layout.fine[i], strict=True)]
        kind = "remainder" if region.holes else "box"
        rows.append((i, kind, region.box.lo.tolist(), region.box.hi.tolist(), [side(h) for h in region.holes], fine, int(n), int(n * layout.row_bytes), (files or {}).get(i, [])))
    for i, c in enumerate(layout.copies):
        rows.append((i, "copy", c.box.lo.tolist(), c.box.hi.tolist(), [], [], int(c.rows), int(c.rows * layout.row_bytes), []))
    return spark.createDataFrame(rows, MANIFEST)


def to_json(layout: Layout) -> str:
    """Tree, domain and copies as text."""
    nodes = []
    for n in layout.tree.nodes:
        s = n.split
        split = None if s is None else {"kind": s.kind, "dim": s.dim, "cut": s.cut if s.kind == "axis" else None, "lo": None if s.lo is None else s.lo.tolist(), "hi": None if s.hi is None else s.hi.tolist()}
        nodes.append({"lo": n.region.box.lo.tolist(), "hi": n.region.box.hi.tolist(), "holes": [[h.lo.tolist(), h.hi.tolist()] for h in n.region.holes], "size": n.size, "children": n.children, "leaf": n.leaf, "depth": n.depth, "split": split})
    fine = None if layout.fine is None else [[a.tolist(), b.tolist()] for a, b in layout.fine]
    copies = [[c.box.lo.tolist(), c.box.hi.tolist(), c.rows, c.query] for c in layout.copies]
    d = layout.domain
    return json.dumps({"name": layout.name, "dims": d.dims, "kinds": d.kinds, "lo": d.lo.tolist(), "hi": d.hi.tolist(), "rows": layout.rows.tolist(), "row_bytes": layout.row_bytes, "nodes": nodes, "fine": fine, "copies": copies, "batches": layout.batches, "schema": layout.schema})


def from_json(text: str) -> Layout:
    x = json.loads(text)
    domain = Domain(x["dims"], np.array(x["lo"]), np.array(x["hi"]), x["kinds"])
    tree = Tree(domain, 0)
    tree.nodes = []
    for n in x["nodes"]:
        s = n["split"]
        split = None if s is None else Split(s["kind"], 0.0, s["dim"], np.nan if s["cut"] is None else s["cut"], None if s["lo"] is None else np.array(s["lo"]), None if s["hi"] is None else np.array(s["hi"]))
        tree.nodes.append(Node(Region(Box(n["lo"], n["hi"]), [Box(*h) for h in n["holes"]]), n["size"], split, n["children"], n["depth"], n["leaf"]))
    layout = Layout.of(tree, x["name"])
    layout.rows, layout.row_bytes = np.array(x["rows"], np.int64), x["row_bytes"]
    d = len(domain.dims)
    layout.fine = None if x["fine"] is None else [(np.array(a).reshape(-1, d), np.array(b).reshape(-1, d)) for a, b in x["fine"]]
    layout.copies = [Copy(Box(a, b), n, q) for a, b, n, q in x["copies"]]
    layout.batches, layout.schema = x.get("batches", []), x.get("schema")
    return layout


def _put(df: DataFrame, layout: Layout, data: str, mode: str, files: int | None = None, sort: bool = True) -> dict[int, int]:
    """Route rows and write them by partition, each in few files: the rows of each partition."""
    routed = assign(df, layout)
    counts = {r["part_id"]: r["rows"] for r in routed.groupBy("part_id").agg(F.count("*").alias("rows")).collect()}  # one row a partition
    slices = sum(-(-n // SALT_ROWS) for n in counts.values())
    tasks = files or max(1, min(slices, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    dealt = routed.repartitionById(tasks, _task(counts, tasks))
    if sort:
        dealt = dealt.sortWithinPartitions("part_id", *layout.dims)
    dealt.write.mode(mode).partitionBy("part_id").parquet(data)
    return counts


def _task(counts: dict[int, int], tasks: int) -> Column:
    """The task that writes a row: partitions in order, about equally many rows a task; of a partition much larger than the others, by salt."""
    part, done, total = F.col("part_id"), 0, max(sum(counts.values()), 1)
    first, salted = [], []
    for i in sorted(counts):
        slices = max(1, -(-counts[i] // SALT_ROWS))
        at = [min(int((done + counts[i] * (k + 0.5) / slices) * tasks / total), tasks - 1) for k in range(slices)]
        done += counts[i]
        if slices > 1:
            salted.append((i, at))
        elif not first or first[-1][1] != at[0]:
            first.append((i, at[0]))

    def search(some):
        if len(some) < 2:
            return F.lit(some[0][1] if some else 0)
        half = len(some) // 2
        return F.when(part < some[half][0], search(some[:half])).otherwise(search(some[half:]))

    out = search(first)
    for i, at in salted:
        out = F.when(part == i, F.get(F.lit(at), F.floor(F.rand(11) * len(at)).cast("int"))).otherwise(out)
    return out.cast("int")


def _publish(spark: SparkSession, layout: Layout, path: str) -> None:
    """Write manifest and tree as the next version.  A version is there once its tree file has its name: readers see the old one or the new one."""
    version = (_versions(spark, path) or [-1])[-1] + 1
    manifest(spark, layout).coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest/version={version}")
    work = f"{path}/layout/.{uuid.uuid4().hex}"
    spark.createDataFrame([(to_json(layout),)], "value string").coalesce(1).write.text(work)
    system, root = _system(spark, f"{path}/layout")
    part = next(f.getPath() for f in system.listStatus(_path(spark, work)) if f.getPath().getName().startswith("part-"))
    if not system.rename(part, _path(spark, f"{path}/layout/{version}.json")):
        raise RuntimeError(f"another writer published version {version} of {path}")
    system.delete(_path(spark, work), True)


def _path(spark: SparkSession, path: str):
    return spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)


def _system(spark: SparkSession, path: str):
    root = _path(spark, path)
    return root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), root


def _versions(spark: SparkSession, path: str) -> list[int]:
    system, root = _system(spark, f"{path}/layout")
    if not system.exists(root):
        return []
    names = [f.getPath().getName() for f in system.listStatus(root)]
    return sorted(int(n[:-5]) for n in names if n.endswith(".json") and n[:-5].isdigit())


def write(df: DataFrame, layout: Layout, path: str, files: int | None = None, sort: bool = True) -> Layout:
    """Route and store all rows in place of what lies at ``path``; the layout comes back with true sizes."""
    spark = df.sparkSession
    for old in ("data", "copies", "batches", "layout", "manifest"):
        system, root = _system(spark, f"{path}/{old}")
        system.delete(root, True)
    layout.batches, layout.schema = [], df.schema.json()
    layout.resized(_put(df, layout, f"{path}/data", "overwrite", files, sort))
    if layout.copies:
        write_copies(df, layout, f"{path}/copies")
    _publish(spark, layout, path)
    return layout


def append(df: DataFrame, path: str, batch: str | None = None) -> Layout:
    """Route new rows into a stored layout: into its partitions and its copies; fine boxes grow over them, sizes are added up.

    The widened layout is published before the rows are written, so a reader
    never skips a partition that already holds a new row.  With ``batch`` the rows lie under a name of
    their own and a batch that comes again replaces itself and counts once.
    """
    spark = df.sparkSession
    layout = load(spark, path)
    again = batch is not None and batch in layout.batches
    if layout.fine is not None:
        _widen(layout, df)
    added = {}
    if not again:
        added = {r["part_id"]: r["n"] for r in assign(df, layout).groupBy("part_id").agg(F.count("*").alias("n")).collect()}
        layout.rows = layout.rows + np.array([added.get(i, 0) for i in range(len(layout.regions))], np.int64)
        if layout.copies:
            grown = {r["copy_id"]: r["n"] for r in rows_of_copies(df, layout).groupBy("copy_id").agg(F.count("*").alias("n")).collect()}
            for i, c in enumerate(layout.copies):
                c.rows += grown.get(i, 0)
        if batch is not None:
            layout.batches.append(batch)
    _publish(spark, layout, path)
    name, mode = (f"batches/{batch}", "overwrite") if batch is not None else (f"batches/{uuid.uuid4().hex}", "errorifexists")
    _put(df, layout, f"{path}/{name}/data", mode)
    if layout.copies:
        write_copies(df, layout, f"{path}/{name}/copies", mode)
    return layout


def _widen(layout: Layout, df: DataFrame) -> None:
    """Grow the last fine box of each partition over the new rows in it, one aggregation of a row a partition."""
    dims = layout.dims
    routed = assign(df.select(*dims), layout).where("part_id >= 0")
    coded = routed.select("part_id", *[encoded(routed, d).alias(d) for d in dims])
    bounds = coded.groupBy("part_id").agg(F.array(*[F.min(d) for d in dims]).alias("lo"), F.array(*[F.max(d) for d in dims]).alias("hi"))
    for r in bounds.collect():
        lo, hi = layout.fine[r["part_id"]]
        new_lo, new_hi = np.array(r["lo"], float), np.nextafter(np.array(r["hi"], float), np.inf)
        if not len(lo):
            layout.fine[r["part_id"]] = new_lo[None], new_hi[None]
            continue
        # the box that grows least
        wide = np.prod(np.maximum(hi, new_hi) - np.minimum(lo, new_lo), axis=1) - np.prod(hi - lo, axis=1)
        k = int(wide.argmin())
        lo, hi = lo.copy(), hi.copy()
        lo[k], hi[k] = np.minimum(lo[k], new_lo), np.maximum(hi[k], new_hi)
        layout.fine[r["part_id"]] = lo, hi


def exists(spark: SparkSession, path: str) -> bool:
    return bool(_versions(spark, path))


def compact(spark: SparkSession, path: str, target: str) -> Layout:
    """A stored layout with its appended batches written into few files a partition, at ``target``."""
    layout = load(spark, path)
    return write(stored_rows(spark, path).drop("part_id"), layout, target)


def load(spark: SparkSession, path: str) -> Layout:
    """The latest version of the layout."""
    version = _versions(spark, path)[-1]
    return from_json("".join(r[0] for r in spark.read.text(f"{path}/layout/{version}.json", wholetext=True).collect()))


def stored_rows(spark: SparkSession, path: str, kind: str = "data") -> DataFrame:
    """All stored rows with their partition (or copy): the first write and the appended batches.

    A write without rows leaves no partitions; where none holds any, the schema comes from the layout.
    """
    system, root = _system(spark, f"{path}/batches")
    first = f"{path}/{kind}"
    batches = [f"{path}/batches/{f.getPath().getName()}/{kind}" for f in system.listStatus(root)] if system.exists(root) else []
    found = None
    for at in [first, *batches]:
        if _holds_rows(spark, at):
            part = spark.read.parquet(at) if found is None else spark.read.schema(found.schema).parquet(at)
            found = part if found is None else found.unionByName(part)
    if found is None:
        schema = load(spark, path).schema
        if schema is None:
            raise ValueError(f"{path} holds no rows and its layout no schema")
        key = "part_id" if kind == "data" else "copy_id"
        found = spark.createDataFrame([], StructType.fromJson(json.loads(schema)).add(key, IntegerType()))
    return found


def _holds_rows(spark: SparkSession, path: str) -> bool:
    """Whether there is a partition folder below ``path``."""
    system, root = _system(spark, path)
    return system.exists(root) and any("=" in f.getPath().getName() for f in system.listStatus(root))


def parts_for(spark: SparkSession, layout: Layout, where: str) -> tuple[dict, list[int]]:
    """(what the router chose, all part ids to read) for a predicate."""
    found = to_boxes(spark, where, layout.dims, kinds=layout.domain.kinds)
    chosen = plan(layout, found.boxes) if found.boxes else {"parts": []}
    ids = list(chosen.get("parts", []))
    # null partitions: those whose nulls the predicate can accept; copies hold no row with a null
    extra = [-1 - m for m in found.null_masks]
    if extra and "copy" in chosen:
        chosen = {"parts": sorted({i for b in found.boxes for i in layout.touched(b)})}
        ids = chosen["parts"]
    ids = [*ids, *extra]
    return chosen, ids


def read(spark: SparkSession, path: str, where: str, layout: Layout | None = None) -> DataFrame:
    """Rows the predicate accepts, from the partitions it can meet only.  The predicate itself is always applied."""
    layout = layout or load(spark, path)
    chosen, ids = parts_for(spark, layout, where)
    if "copy" in chosen:
        return stored_rows(spark, path, "copies").where(F.col("copy_id") == chosen["copy"]).where(where).drop("copy_id")
    return _rows_of(spark, path, layout, ids).where(where).drop("part_id")


NAMED = 200  # partitions that a read names; beyond, the filter on the partition column prunes


def _rows_of(spark: SparkSession, path: str, layout: Layout, ids: list[int]) -> DataFrame:
    """Rows of some partitions.  Few are read from their directories by name, so that the others are not even listed."""
    system, batches = _system(spark, f"{path}/batches")
    if len(ids) > NAMED or system.exists(batches):
        return stored_rows(spark, path).where(part_filter(ids))
    held = [f"{path}/data/part_id={i}" for i in ids if (layout.rows[i] > 0 if i >= 0 else system.exists(_path(spark, f"{path}/data/part_id={i}")))]
    if not held:
        return stored_rows(spark, path).where(F.lit(False))
    return spark.read.option("basePath", f"{path}/data").parquet(*held).where(part_filter(ids))


def files_of(spark: SparkSession, path: str, ids: list[int]) -> list[str]:
    """Directories of the given partitions, for readers that take explicit lists."""
    return [f"{path}/data/part_id={i}" for i in ids]


def file_bytes(spark: SparkSession, path: str) -> dict[int, int]:
    """True bytes of each partition's files, by Hadoop's listing."""
    system, root = _system(spark, f"{path}/data")
    batches = _path(spark, f"{path}/batches")
    roots = [root, *[_path(spark, f"{path}/batches/{f.getPath().getName()}/data") for f in (system.listStatus(batches) if system.exists(batches) else ())]]
    out: dict[int, int] = {}
    for r in roots:
        for folder in system.listStatus(r) if system.exists(r) else ():
            name = folder.getPath().getName()
            if name.startswith("part_id="):
                out[int(name[8:])] = out.get(int(name[8:]), 0) + system.getContentSummary(folder.getPath()).getLength()
    return out


def bytes_read(spark: SparkSession, path: str, where: str, layout: Layout | None = None, held: dict[int, int] | None = None) -> int:
    """Bytes of the files a predicate reads: the physical check of the cost model.  ``held``: the files' bytes, where they are known."""
    held = file_bytes(spark, path) if held is None else held
    _, ids = parts_for(spark, layout or load(spark, path), where)
    return sum(held.get(i, 0) for i in ids)


def export(frame: DataFrame, path: str, kind: str = "json") -> None:
    """Manifest, workload or results as JSON, Parquet or (nested columns as JSON text) CSV."""
    if kind == "csv":
        nested = [n for n, t in frame.dtypes if t.startswith(("array", "struct", "map"))]
        frame = frame.withColumns({n: F.to_json(n) for n in nested})
        frame.write.mode("overwrite").option("header", True).csv(path)
    else:
        frame.write.mode("overwrite").format(kind).save(path)
