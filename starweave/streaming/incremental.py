"""Components of a growing graph, and event edges from streams."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.listener import StreamingQueryListener

from starweave.operators.edges import as_edges, canonical_edges
from starweave.plans.methods import filtered
from starweave.plans.scratch import drop, materialize


class IncrementalComponents:
    """Labels kept in a folder, as a base and one set of changes per micro-batch.

    A batch's edges are joined to the labels of their ends only; the graph of touched components, of a batch's
    size, is solved anew, and only new and changed labels are written. After ``compact`` batches a new base is written and
    what it replaces is removed, but for the one before it. A batch that is repeated after a failure finds its
    changes there and does nothing.
    """

    SCHEMA = "node long, component long, version long"

    def __init__(self, spark: SparkSession, folder: str, compact: int = 16, **options):
        self.spark, self.folder, self.compact, self.options = spark, folder.rstrip("/"), compact, options

    def _path(self, kind: str, version: int) -> str:
        return f"{self.folder}/{kind}={version}"

    def _versions(self, kind: str) -> list[int]:
        """Complete folders of a kind, ascending."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.folder)
        fs = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = [s.getPath().getName() for s in fs.listStatus(path)] if fs.exists(path) else []
        found = sorted(int(n.partition("=")[2]) for n in names if n.startswith(f"{kind}="))
        return [v for v in found if fs.exists(self.spark._jvm.org.apache.hadoop.fs.Path(f"{self._path(kind, v)}/_SUCCESS"))]

    def latest(self, below: int | None = None) -> int:
        return max((v for v in self._versions("version") if below is None or v < below), default=-1)

    def labels(self, version: int | None = None) -> DataFrame:
        """(node, component) after a batch, or after the last one."""
        version = self.latest() if version is None else version
        base = max((v for v in self._versions("base") if v <= version), default=None)
        paths = [self._path("base", base)] if base is not None else []
        paths += [self._path("version", v) for v in self._versions("version") if v <= version and (base is None or v > base)]
        rows = self.spark.read.schema(self.SCHEMA).parquet(*paths) if paths else self.spark.createDataFrame([], self.SCHEMA)
        return rows.groupBy("node").agg(F.max_by("component", "version").alias("component"))

    def add(self, edges: DataFrame, batch_id: int) -> None:
        """Use as ``foreachBatch``: edges (src, dst)."""
        if batch_id in self._versions("version"):
            return
        old = self.labels(self.latest(batch_id))
        pairs = as_edges(edges, "src", "dst")
        a, b = old.select(F.col("node").alias("src"), F.col("component").alias("ca")), old.select(F.col("node").alias("dst"), F.col("component").alias("cb"))
        seen = materialize(pairs.join(a, "src", "left").join(b, "dst", "left"), "batch")
        named = seen.select("src", "dst", F.coalesce("ca", "src").alias("ca"), F.coalesce("cb", "dst").alias("cb"))
        moved = materialize(filtered(canonical_edges(named, "ca", "cb"), **self.options).labels.select(F.col("node").alias("was"), F.col("component").alias("now")), "moved")
        new = F.inline(F.array(F.struct(F.col("src").alias("node"), F.col("ca").isNull().alias("new")), F.struct(F.col("dst").alias("node"), F.col("cb").isNull().alias("new"))))
        fresh = seen.select(new).filter("new").select("node", F.col("node").alias("component"), F.lit(True).alias("new")).distinct()
        known = old.withColumn("new", F.lit(False)).join(moved.filter("was <> now").select("was"), F.col("component") == F.col("was"), "left_semi")
        whole = known.unionByName(fresh).join(moved, F.col("component") == F.col("was"), "left")
        changed = whole.select("node", F.coalesce("now", "component").alias("component"), F.lit(batch_id).cast("long").alias("version"))
        changed.write.mode("overwrite").parquet(self._path("version", batch_id))
        if len([v for v in self._versions("version") if v > max(self._versions("base"), default=-1)]) >= self.compact:
            self._rebase(batch_id)

    def _rebase(self, version: int) -> None:
        before = max(self._versions("base"), default=-1)
        self.labels(version).withColumn("version", F.lit(version).cast("long")).write.mode("overwrite").parquet(self._path("base", version))
        for kind in ("base", "version"):
            for v in self._versions(kind):
                if v < before:
                    drop(self.spark, self._path(kind, v))

    def follow(self, stream: DataFrame, checkpoint: str):
        """Start the query over a stream of (src, dst)."""
        return stream.writeStream.foreachBatch(self.add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def event_stream(spark: SparkSession, path: str, schema, late: str = "2 hours") -> DataFrame:
    """A stream of event files with a watermark; ``ts`` becomes a zoned timestamp."""
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def on_time(events: DataFrame) -> DataFrame:
    """Events of a stream with a watermark, without those that come behind it and without repeats of an event within
    it. A watermark alone drops nothing: only a step with state does, and reports how many, to ``LateRows``."""
    return events.dropDuplicatesWithinWatermark(["event_id"])


class LateRows(StreamingQueryListener):
    """Counts the rows that each query's steps with state have dropped behind the watermark: ``dropped[query id]``. Give it to
    ``spark.streams.addListener``; reports arrive shortly after their batch."""

    def __init__(self) -> None:
        self.dropped: Counter[str] = Counter()
        self.ended: set[str] = set()

    def onQueryStarted(self, event) -> None:
        pass

    def onQueryProgress(self, event) -> None:
        self.dropped[str(event.progress.id)] += sum(o.numRowsDroppedByWatermark for o in event.progress.stateOperators)

    def onQueryIdle(self, event) -> None:
        pass

    def onQueryTerminated(self, event) -> None:
        self.ended.add(str(event.id))


def windowed_edges(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Events linked to a node for their user and window: edges (window_start, src, dst). The window is folded into
    the node's id, which is negative, so nothing is grouped; late events go before, by ``on_time``."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    start = w.getField("start")
    return events.select(start.alias("window_start"), F.col("event_id").alias("src"), (-1 - F.shiftrightunsigned(F.xxhash64("user_id", start), 1)).alias("dst"))


def sessions(events: DataFrame, gap: str) -> DataFrame:
    """Session windows (user_id, session_start, n_events) of a stream or table."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n_events")).select("user_id", F.col("w.start").alias("session_start"), "n_events")


def chain_edges(events: DataFrame, idle: str = "30 days") -> DataFrame:
    """Stateful: each event linked to the user's last event before it, over micro-batches: (src, dst, late).

    The state is one event a user, by time and id. An event that comes after a later one of its user has been linked is
    never linked the wrong way round: it's a row with no dst, marked late, to be counted. The state goes once
    the watermark has passed a user's last event by ``idle``; the user's next event then begins a new chain.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    silent = int(pd.Timedelta(idle).total_seconds() * 1000)

    def link(key, frames, state: GroupState):
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        micros = (pd.to_datetime(rows["ts"], utc=True) - pd.Timestamp(0, tz="UTC")) // pd.Timedelta(microseconds=1)
        rows = list(zip(micros.tolist(), rows["event_id"].tolist()))
        last = state.get if state.exists else None
        late = [r for r in rows if last is not None and r <= tuple(last)]
        chain = ([] if last is None else [tuple(last)]) + rows[len(late) :]
        if chain:
            state.update(chain[-1])
            state.setTimeoutTimestamp(max(chain[-1][0] // 1000, state.getCurrentWatermarkMs()) + silent)
        out = [(b[1], a[1], False) for a, b in zip(chain, chain[1:])] + [(i, None, True) for _, i in late]
        if out:
            yield pd.DataFrame(out, columns=["src", "dst", "late"]).astype({"src": "int64", "dst": "Int64", "late": bool})

    return events.groupBy("user_id").applyInPandasWithState(link, "src long, dst long, late boolean", "ts long, last long", "append", GroupStateTimeout.EventTimeTimeout)
