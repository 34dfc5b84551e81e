"""Tables kept in layers of falling priority, so that a query can stop early.

A layer holds the rows of one power of two of the priority; the top layers, which hold few rows, are one.
Everything unread has a lower priority than everything read, so k+1 hits in whole layers hold the sample
of any subset.  Layers about double in size downwards, so reading one too many costs at most twice.

The schema and the rows of each layer are written beside the data, so a scan plans its steps without
touching a file, and each step reads only the layers it adds: one pass takes the best k+1 hits and counts
them.  Rows are also kept by attribute on request, as (value, q) in order, for many-valued attributes.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..functions.numbers import alpha, level_of, priority
from ..operators.items import ItemSpec, with_priority
from ..operators.measures import scanned
from ..operators.sample import _cut, check_oblivious, top_items
from .storage import checkpointed

#: Up to this many hits of a step are held on the driver; more go to the shared folder.
HELD = 20_000
NO_WEIGHT = -2000  # the layer of items of weight 0


@dataclass
class Scan:
    """The sample found, and what it took."""

    sample: DataFrame
    layers_read: int
    layers: int
    rows_read: int
    hits: int


@dataclass
class Manifest:
    """What is known of a store without reading its data."""

    schema: str
    keys: list[str]
    rows: dict[int, int] = field(default_factory=dict)

    def text(self) -> str:
        return json.dumps({"schema": self.schema, "keys": self.keys, "rows": {str(k): n for k, n in self.rows.items()}})

    @staticmethod
    def of(text: str) -> Manifest:
        found = json.loads(text)
        return Manifest(found["schema"], found["keys"], {int(k): n for k, n in found["rows"].items()})


class PriorityStore:
    """A folder of Parquet, partitioned by layer (and by few-valued attributes, if asked), sorted by priority inside."""

    def __init__(self, spark: SparkSession, path: str, spec: ItemSpec, seed: str | int = "s1", mode: str = "md5"):
        self.spark, self.path, self.spec, self.seed, self.mode = spark, path, spec, seed, mode
        self._pinned: DataFrame | None = None
        self._pinned_layers: frozenset[int] = frozenset()
        self._known: Manifest | None = None

    # ---- files

    def _file(self, name: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        return path, path.getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _write_manifest(self, known: Manifest) -> None:
        path, fs = self._file("_layers.json")  # readers pass over names that begin with a line
        out = fs.create(path, True)
        out.write(bytearray(known.text().encode()))
        out.close()
        self._known = known

    def manifest(self) -> Manifest:
        """Schema and rows by layer, read once a store object."""
        if self._known is None:
            path, fs = self._file("_layers.json")
            stream = fs.open(path)
            reader = self.spark._jvm.java.util.Scanner(stream, "UTF-8").useDelimiter("\\A")
            self._known = Manifest.of(reader.next())
            stream.close()
        return self._known

    def _level(self) -> Column:
        return F.when(F.col("q") > 0, level_of(F.col("q"))).otherwise(F.lit(NO_WEIGHT))

    def write(self, df: DataFrame, index_by: Sequence[str] = (), head_rows: int = 4096, by_value: Sequence[str] = ()) -> PriorityStore:
        """Store a table; the layers that together hold up to ``head_rows`` rows are merged into one.

        ``index_by`` makes folders by value inside a layer, for attributes of few values; each attribute of
        ``by_value`` gets a copy of the rows in order of (value, priority), for any number of values.
        """
        ready = with_priority(df, self.spec, self.seed, self.mode)
        counts = {r["layer"]: r["n"] for r in ready.groupBy(self._level().alias("layer")).agg(F.count(F.lit(1)).alias("n")).collect()}
        held, head = 0, max(counts, default=0)
        for layer in sorted(counts, reverse=True):
            held += counts[layer]
            if held > head_rows and layer != max(counts):
                break
            head = layer
        layered = ready.withColumn("layer", F.least(self._level(), F.lit(head)))
        keys = ["layer", *index_by]
        # one exchange; a heavy layer is spread over several tasks by the item's hash
        spread = layered.repartition(*keys, F.pmod(F.xxhash64(*self.spec.hashed), F.lit(8)))
        spread.sortWithinPartitions(*keys, F.desc("q")).write.mode("overwrite").partitionBy(*keys).parquet(self.path)
        rows: dict[int, int] = {}
        for layer, n in counts.items():
            rows[min(layer, head)] = rows.get(min(layer, head), 0) + n
        self._write_manifest(Manifest(_ddl(layered), keys, rows))
        for name in by_value:
            ordered = ready.withColumn("__value", F.col(name).cast("string")).repartitionByRange("__value", F.desc("q"))
            ordered.sortWithinPartitions("__value", F.desc("q")).write.mode("overwrite").parquet(f"{self.path}_by_{name}")
        return self

    def append(self, more: DataFrame) -> PriorityStore:
        """New rows go to the layers they belong to; stored rows keep their role."""
        known = self.manifest()
        top = max(known.rows, default=0)
        ready = with_priority(more, self.spec, self.seed, self.mode).withColumn("layer", F.least(self._level(), F.lit(top)))
        added = {r["layer"]: r["n"] for r in ready.groupBy("layer").agg(F.count(F.lit(1)).alias("n")).collect()}
        ready.write.mode("append").partitionBy(*known.keys).parquet(self.path)
        self._write_manifest(Manifest(known.schema, known.keys, {k: known.rows.get(k, 0) + added.get(k, 0) for k in {*known.rows, *added}}))
        return self

    def read(self, layers: Sequence[int] | None = None) -> DataFrame:
        """The rows of all layers, or of some: only their folders are listed, with the schema known."""
        known = self.manifest()
        reader = self.spark.read.schema(StructType.fromDDL(known.schema))
        if layers is None:
            return reader.parquet(self.path)
        return reader.option("basePath", self.path).parquet(*[f"{self.path}/layer={k}" for k in layers])

    def layers(self) -> list[int]:
        """Layer numbers from the top."""
        return sorted((k for k, n in self.manifest().rows.items() if n), reverse=True)

    def pin(self, layers: int) -> DataFrame:
        """Keep the top layers in memory (and on disk beyond it)."""
        top = self.layers()[:layers]
        self._pinned, self._pinned_layers = self.read(top).persist(), frozenset(top)
        return self._pinned

    # ---- scans

    def _steps(self, layers: list[int], k: int):
        """Layers to read next; the share of hits so far tells how many.  Sends back rows and hits."""
        rows = self.manifest().rows
        at, seen, hits = 0, 0, 0
        while at < len(layers):
            share = hits / seen if seen else 1.0
            need, to = (k + 1 - hits) / share if share else 2 * seen, at
            got = 0
            while to < len(layers) and (got < need or to == at):
                got += rows[layers[to]]
                to += 1
            hits += yield layers[at:to]
            seen += got
            at = to
            if hits >= k + 1:
                return

    def scan_until(self, k: int, where: str | Column | None = None, selector: Callable[[DataFrame], DataFrame] | None = None) -> Scan:
        """The sample of a subset, reading layers from the top until k+1 hits are in.

        ``selector`` may join outside information to the rows read; it is not shown the priorities.  Each
        step reads the layers that the hits so far call for, one at least, and never one a second time.
        """
        known, layers = self.manifest(), self.layers()
        if where is not None:
            check_oblivious(self.read(layers[:1] or None), where)  # the columns are all it looks at
        steps = self._steps(layers, k)
        found, read, hits = None, 0, 0
        try:
            new = next(steps)
            while True:
                read += len(new)
                best, n = self._best(new, k, where, selector)
                found = best if found is None else found.unionByName(best)
                hits += n
                new = steps.send(n)
        except StopIteration:
            pass
        if found is None:
            found = self.read()
        rows = sum(known.rows[x] for x in layers[:read])
        sample = _cut(top_items(found, self.spec, k + 1), self.spec, k).withColumn("scope", F.lit("subset"))
        return Scan(sample, read, len(layers), rows, hits)

    def _best(self, layers: list[int], k: int, where, selector) -> tuple[DataFrame, int]:
        """The best k+1 hits of some layers, and the number of all of them, in one pass."""
        part = self._pinned.where(F.col("layer").isin(layers)) if self._pinned_layers >= set(layers) else self.read(layers)
        part = part if where is None else part.where(where)
        if selector is not None:
            shown = [c for c in part.columns if c not in ("q", "layer")]  # behind an alias nothing else can be named
            part = selector(part.select(shown).alias("rows")).withColumn("q", priority("w", alpha(self.spec.hashed, self.seed, self.mode)))
            part = part.withColumn("layer", F.lit(None).cast("int"))
        part, seen = scanned(part, "hits")
        top = part.orderBy(F.desc("q"), *self.spec.keys).limit(k + 1)
        if k < HELD:
            held = top.toArrow()
            best = self.spark.createDataFrame(held, top.schema)
        else:
            best = checkpointed(top)
        return best, seen.get["rows"]

    def scan_value(self, name: str, value, k: int) -> DataFrame:
        """The sample of the rows of one value, from the copy kept by value: only row groups that hold it are read."""
        rows = self.spark.read.parquet(f"{self.path}_by_{name}").where(F.col("__value") == F.lit(str(value))).drop("__value")
        return _cut(top_items(rows, self.spec, k + 1), self.spec, k).withColumn("scope", F.lit("subset"))


def _ddl(df: DataFrame) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)
