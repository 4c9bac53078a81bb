"""Updates: an append buffer above immutable indexed levels, draws over all of them, lazy deletes.

A store is a folder with runs of points and of deleted ids (one Parquet folder each) and numbered manifests.  A
manifest names the live runs with their level and size, the deletes that still matter and the batches taken
in.  It is written after all data it names, and counts once it is complete, so an insert, a merge or a delete
takes effect as a whole or not at all, and ``LevelStore(.., path=store.path)`` goes on from the last one after
a crash.  A folder has one writer at a time.

Level 0 is not indexed.  When a level outgrows ``base * growth ** level`` its runs are merged into the next one
and indexed anew.  A batch number is taken in once only; batches without a number are always taken in.
Points and deletes carry the number of their manifest: a delete hides the points that came before it, so an
id that is inserted again afterwards is alive.  A merge leaves dead points out, and deletes that no run
can hold points for any more are dropped.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import alias
from ..functions.geometry import Box
from ..functions.rng import below
from ..plans import layouts
from ..plans.layouts import Index
from ..plans.storage import shared_dir, written
from .cover import cover, in_box
from .draw import descend


class LevelStore:
    """Points under insertion and deletion, queried as one set."""

    def __init__(self, spark: SparkSession, schema: str, d: int = 2, base: int = 1024, growth: int = 4, leaf_size: int = layouts.LEAF, build: Callable = layouts.morton, dead_share: float = 0.25, path: str | None = None):
        self.spark, self.schema, self.d, self.base, self.growth, self.leaf_size, self.build, self.dead_share = spark, f"{schema}, v bigint", d, base, growth, leaf_size, build, dead_share
        self.path = path or f"{shared_dir(spark)}/levels-{uuid.uuid4().hex[:12]}"
        self.runs: list[dict] = []
        self.tombs: list[dict] = []
        self.upto, self.batches = 0, set()  # all batches below upto are in, and these
        self.version = 0
        self.indexes: dict[str, tuple[Index, int]] = {}
        self.dead = 0
        self.written_rows = 0
        self._open()

    def _open(self) -> None:
        """Takes up the last complete manifest; numbers of incomplete ones are not used again."""
        names = sorted(self._names("manifests"))
        done = [n for n in names if "_SUCCESS" in self._names(f"manifests/{n}")]
        if done:
            state = json.loads(self.spark.read.text(f"{self.path}/manifests/{done[-1]}").first()[0])
            self.runs, self.tombs, self.upto, self.batches = state["runs"], state["tombs"], state["upto"], set(state["batches"])
            self.dead = self.tombstones().count() if self.tombs else 0
        self.version = int(names[-1]) if names else 0

    def _folder(self, name: str):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _names(self, folder: str) -> list[str]:
        fs, path = self._folder(folder)
        return [x.getPath().getName() for x in fs.listStatus(path)] if fs.exists(path) else []

    def _commit(self, runs: list[dict] | None = None, tombs: list[dict] | None = None, batch: int | None = None) -> None:
        """Publishes a new state; the old one holds until its manifest is complete."""
        runs, tombs = self.runs if runs is None else runs, self.tombs if tombs is None else tombs
        clean = min((r["clean"] for r in runs), default=self.version)
        tombs = [t for t in tombs if t["v"] > clean]
        upto, batches = self.upto, self.batches | ({batch} if batch is not None else set())
        while upto in batches:
            upto += 1
        batches = {b for b in batches if b >= upto}
        version = self.version + 1
        text = json.dumps({"runs": runs, "tombs": tombs, "upto": upto, "batches": sorted(batches)})
        self.spark.createDataFrame([(text,)], "value string").coalesce(1).write.text(f"{self.path}/manifests/{version:012d}")
        self.runs, self.tombs, self.upto, self.batches, self.version = runs, tombs, upto, batches, version

    def _write(self, points: DataFrame, level: int, clean: int) -> dict:
        """A run of points (pid, c*, w, v); clean is the version up to which no deleted point is in it."""
        name = f"run-{uuid.uuid4().hex[:12]}"
        points.select("pid", *(f"c{i}" for i in range(self.d)), "w", "v").write.parquet(f"{self.path}/{name}")
        n = self.spark.read.schema(self.schema).parquet(f"{self.path}/{name}").count()
        self.written_rows += n
        return {"name": name, "level": level, "n": n, "clean": clean}

    def _read(self, runs: list[dict]) -> DataFrame:
        rows = self.spark.read.schema(self.schema)
        return rows.parquet(*[f"{self.path}/{r['name']}" for r in runs]) if runs else self.spark.createDataFrame([], self.schema)

    def _points(self, level: int) -> DataFrame:
        return self.alive(self._read([r for r in self.runs if r["level"] == level]))

    def levels(self) -> list[int]:
        return sorted({r["level"] for r in self.runs})

    def size(self, level: int) -> int:
        return sum(r["n"] for r in self.runs if r["level"] == level)

    def insert(self, points: DataFrame, batch: int | None = None) -> None:
        """Appends a batch to level 0; the same batch number again changes nothing."""
        if batch is not None and (batch < self.upto or batch in self.batches):
            return
        run = self._write(points.withColumn("v", F.lit(self.version + 1).cast("bigint")), 0, self.version + 1)
        self._commit([*self.runs, run], batch=batch)
        self.compact()

    def _merge(self, old: list[dict], target: int) -> None:
        run = self._write(self.alive(self._read(old)), target, self.version)
        self._commit([*(r for r in self.runs if r not in old), run])

    def compact(self, force: bool = False) -> None:
        level = 0
        while level <= max(self.levels(), default=0):
            if self.size(level) > self.base * self.growth**level or (force and self.size(level)):
                self._merge([r for r in self.runs if r["level"] in (level, level + 1)], level + 1)
                force = False
            level += 1

    def delete(self, pids: DataFrame) -> None:
        """Marks the points held so far as dead; when their share passes dead_share everything is rebuilt without them."""
        name, v = f"dead-{uuid.uuid4().hex[:12]}", self.version + 1
        pids.select("pid", F.lit(v).cast("bigint").alias("v")).write.parquet(f"{self.path}/{name}")
        self._commit(tombs=[*self.tombs, {"name": name, "v": v}])
        self.dead = self.tombstones().count() if self.tombs else 0
        if self.runs and self.dead > self.dead_share * sum(r["n"] for r in self.runs):
            self._merge(list(self.runs), max(self.levels()) + 1)
            self.dead = 0

    def tombstones(self, since: int = 0) -> DataFrame:
        """(pid, dead): deleted ids and the version of their last delete after since."""
        names = [f"{self.path}/{t['name']}" for t in self.tombs if t["v"] > since]
        return self.spark.read.schema("pid bigint, v bigint").parquet(*names).groupBy("pid").agg(F.max("v").alias("dead"))

    def alive(self, points: DataFrame) -> DataFrame:
        """Of points that carry their version v, those that no later delete names."""
        if not self.tombs:
            return points
        dead = self.tombstones().withColumnRenamed("pid", "_pid")
        return points.join(dead, (F.col("pid") == F.col("_pid")) & (F.col("dead") > F.col("v")), "left_anti")

    def index(self, level: int) -> Index:
        """The index of a level, without the points that were dead when it was built."""
        key = "|".join(sorted(r["name"] for r in self.runs if r["level"] == level))
        if key not in self.indexes:
            self.indexes[key] = self.build(self._points(level).drop("v"), self.d, self.leaf_size), self.version
        return self.indexes[key][0]

    def _undeleted(self, level: int, rows: DataFrame) -> DataFrame:
        """rows of an indexed level, without the points deleted since it was built."""
        built = next(v for idx, v in self.indexes.values() if idx is self.index(level))
        return rows.join(self.tombstones(built), "pid", "left_anti") if any(t["v"] > built for t in self.tombs) else rows

    def union(self) -> DataFrame:
        """All live points."""
        return self.alive(self._read(self.runs)).drop("v")

    def vacuum(self) -> int:
        """Deletes what the last manifest does not name and returns the number of folders; no query may be running."""
        live = {x["name"] for x in [*self.runs, *self.tombs]}
        gone = [n for n in self._names("") if n.startswith(("run-", "dead-")) and n not in live]
        gone += [f"manifests/{n}" for n in self._names("manifests") if int(n) < self.version]
        for name in gone:
            fs, path = self._folder(name)
            fs.delete(path, True)
        return len(gone)

    def items(self, boxes: DataFrame, mass: str = "n") -> DataFrame:
        """(qid, level, item, to, mass, interior, node, pid): runs of the indexed levels and single points of level 0."""
        parts = []
        for level in self.levels():
            if level == 0:
                held = in_box(self._points(0), boxes, self.d)
                parts.append(held.select("qid", F.lit(0).alias("level"), F.col("pid").alias("item"), (F.col("pid") + 1).alias("to"), (F.col("w") if mass == "w" else F.lit(1)).cast("bigint").alias("mass"), F.lit(True).alias("interior"), F.lit(None).cast("bigint").alias("node"), "pid"))
            else:
                m = F.col("wsum") if mass == "w" else F.col("hi") - F.col("lo")
                parts.append(cover(self.index(level), boxes).select("qid", F.lit(level).alias("level"), F.col("lo").alias("item"), F.col("hi").alias("to"), m.cast("bigint").alias("mass"), "interior", "node", F.lit(None).cast("bigint").alias("pid")))
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def draw(self, boxes: DataFrame, seed: int = 1, mode: str = "portable", mass: str = "n", factor: int = 4) -> DataFrame:
        """(qid, draw, pid, c*, w, level): one alias table over all levels, then each level's own way to a point.

        Candidates are factor * k + 64 a query at first and four times as many while a box misses draws that
        it can give; dead points are refused as they are drawn.
        """
        items = written(self.items(boxes, mass).withColumn("id", F.col("level").cast("bigint") * F.lit(1 << 56) + F.col("item")), "items")
        live = in_box(self.union(), boxes, self.d).where("w > 0" if mass == "w" else "true").select("qid").distinct()
        want = written(boxes.join(live, "qid", "left_semi"), "boxes")
        table = written(alias.build_sql(items, "qid", "id", "mass"), "alias")
        while True:
            js = want.select("qid", "k", *[c for c in boxes.columns if c not in ("qid", "k")]).withColumn("j", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("k") * factor + 63)))
            rows = alias.draw(js, table, "qid", seed, ["qid", "j"], "run", mode).withColumnRenamed("item", "id").join(items, ["qid", "id"])
            found = []
            own = ["qid", "j", "k", *(f"{m}{i}" for i in range(self.d) for m in ("lo", "hi")), "interior", "level"]
            cols = ["pid", *(f"c{i}" for i in range(self.d)), "w"]
            for level in self.levels():
                here = rows.where(F.col("level") == level)
                if level == 0:
                    found.append(here.join(self._points(0), "pid").select(*own, *cols))
                    continue
                idx = self.index(level)
                here = here.drop("pid")
                here = descend(idx, here, seed, mode) if mass == "w" else here.withColumn("pos", F.col("item") + below(F.col("to") - F.col("item"), seed, "qid", "j", purpose="place", mode=mode))
                found.append(self._undeleted(level, here.join(idx.layout.select("pos", *cols), "pos").select(*own, *cols)).select(*own, *cols))
            got = found[0]
            for f in found[1:]:
                got = got.unionByName(f)
            got = got.where(F.col("interior") | Box(self.d).holds())
            got = written(got.withColumn("draw", F.row_number().over(Window.partitionBy("qid").orderBy("j")).cast("bigint") - 1).where("draw < k"), "drawn")
            short = want.select("qid", "k").join(got.groupBy("qid").agg(F.count("*").alias("n")), "qid", "left").where("coalesce(n, 0) < k")
            if short.isEmpty():
                return got.select("qid", "draw", *cols, "level")
            factor *= 4

    def write_amplification(self) -> float:
        return self.written_rows / max(1, sum(r["n"] for r in self.runs))
