"""Maintenance over a stream of notifications: a micro-batch is a batch of updates, answered together.

No watermark stands on this path: notifications come in order and none may be dropped. What a view's folder holds:

* `log/batch=<id>`: the updates that each batch made ready, with their numbers: the source's signed past;
* `waiting/batch=<id>`: what still stood behind a gap after that batch, and nothing else;
* `base-<n>`: the relations with a compacted past folded in, `view-<n>` the view at that point;
* `changes/batch=<id>`: the signed change of the view that each batch made;
* pointers: the last batch, the last update shown, and where to read base, past and view.

A batch reads its own notifications, the few that waited, and what its tuples join: new tuples are bound, the rest is read
as of each update with its signs. It appends a change and never writes the view again; when the past has grown to a share of
the base it is folded in. A batch that is replayed after a failure finds its number behind the pointer and changes nothing.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from signedviews.functions import signed
from signedviews.operators import maintain
from signedviews.plans.model import ViewSpec
from signedviews.sources import schedule, sinks
from signedviews.sources.ordering import numbered, running_max, seq_bucket
from signedviews.sources.source_log import SourceLog


def notifications(spark: SparkSession, path: str, view: ViewSpec, kinds: dict[str, str], files_per_batch: int = 1) -> DataFrame:
    """A file stream of (seq, rel, sgn, and a struct p_<relation> for each relation)."""
    payload = ", ".join(f"p_{n} struct<{kinds[n]}>" for n in view.names)
    return spark.readStream.schema(f"seq bigint, rel string, sgn int, {payload}").option("maxFilesPerTrigger", files_per_batch).parquet(path)


def contiguous(log: DataFrame, after: int) -> DataFrame:
    """The updates that follow `after` without a gap, each once; what comes behind a gap waits."""
    fresh = log.where(F.col("seq") > after).dropDuplicates(["seq"])
    placed = numbered(fresh, seq_bucket("seq"), ["seq"], "_n")
    return placed.where(F.col("_n") + after == F.col("seq")).drop("_n")


@dataclass
class _NewBound(SourceLog):
    """Only updates after `after` are bound; histories stay whole."""

    after: int = 0

    def log(self, view: ViewSpec, name: str) -> DataFrame | None:
        u = super().log(view, name)
        return u.where(F.col("seq") > self.after) if u is not None else None

    def history(self, view: ViewSpec, name: str) -> DataFrame:
        """The base, its rows with a count of copies, and the whole log since it was made."""
        r = view.relation(name)
        rows = self.base[name].where(r.where) if r.where else self.base[name]
        rows = rows.select(*r.columns, F.lit(0).cast("bigint").alias(f"_s_{name}"), F.col(signed.MULT).alias(f"_m_{name}"))
        log = super().log(view, name)
        return rows.unionByName(log.select(*r.columns, F.col("seq").alias(f"_s_{name}"), F.col("sgn").cast("bigint").alias(f"_m_{name}")))


class StreamMaintainer:
    """Applies micro-batches to a view in `path`. `fold_at`: updates of the past after which it is folded into the base."""

    def __init__(self, view: ViewSpec, base: dict[str, DataFrame], path: str, fold_at: int = 1_000_000):
        self.view, self.base, self.path, self.fold_at = view, base, path, fold_at
        self.spark = next(iter(base.values())).sparkSession

    def start_view(self) -> None:
        if sinks.current(self.spark, self.path) is None:
            rows = {n: df.withColumn(signed.MULT, F.lit(1).cast("bigint")) for n, df in self.base.items()}
            self.view.evaluate(rows).write.mode("overwrite").parquet(f"{self.path}/view-start")
            sinks.put_pointer(self.spark, self.path, 0, {"batch": -1, "shown": 0, "folded": 0, "base": None, "view": "view-start", "log": [], "changes": [], "waiting": None})

    def now(self) -> dict:
        return sinks.current(self.spark, self.path)

    def shown(self) -> int:
        return int(self.now()["shown"])

    def view_now(self) -> DataFrame:
        """The view after the last batch: a snapshot and the changes since."""
        at, out = self.now(), [*self.view.output, signed.MULT]
        first = self.spark.read.parquet(f"{self.path}/{at['view']}").select(*out)
        if not at["changes"]:
            return first
        return signed.add(first, self.spark.read.schema(first.schema).parquet(*(f"{self.path}/changes/batch={i}" for i in at["changes"])).select(*out))

    def _base(self, at: dict, name: str) -> DataFrame:
        if at["base"]:
            return self.spark.read.parquet(f"{self.path}/{at['base']}/{name}")
        return self.base[name].select(*self.view.relation(name).columns, F.lit(1).cast("bigint").alias(signed.MULT))

    def _rows(self, kind: str, batches: list[int], schema) -> DataFrame:
        return self.spark.read.schema(schema).parquet(*(f"{self.path}/{kind}/batch={i}" for i in batches))

    def apply(self, batch: DataFrame, batch_id: int) -> None:
        at = self.now()
        if batch_id <= at["batch"]:
            return
        after, schema = int(at["shown"]), batch.schema
        arrived = batch.where(F.col("seq") > after)
        if at["waiting"] is not None:
            arrived = arrived.unionByName(self._rows("waiting", [at["waiting"]], schema))
        contiguous(arrived, after).write.mode("overwrite").parquet(f"{self.path}/log/batch={batch_id}")
        ready = self._rows("log", [batch_id], schema)
        last = ready.agg(F.max("seq")).first()[0]
        reached = after if last is None else int(last)
        arrived.where(F.col("seq") > reached).dropDuplicates(["seq"]).write.mode("overwrite").parquet(f"{self.path}/waiting/batch={batch_id}")
        at |= {"batch": batch_id, "waiting": batch_id, "shown": reached}
        if last is not None:
            at["log"] = [*at["log"], batch_id]
            past = self._rows("log", at["log"], schema)
            src = self._source(at, past, after)
            answers = maintain.all_terms(self.view, src, schedule.worst(self.spark, reached), most=1, state="owner")
            signed.consolidate(answers.select(*self.view.output, signed.MULT)).write.mode("overwrite").parquet(f"{self.path}/changes/batch={batch_id}")
            at["changes"] = [*at["changes"], batch_id]
            if reached - int(at["folded"]) >= self.fold_at:
                at = self._fold(at, src, batch_id)
        sinks.put_pointer(self.spark, self.path, batch_id + 1, at)

    def _source(self, at: dict, past: DataFrame, after: int) -> _NewBound:
        log = {n: past.where(F.col("rel") == n).select("seq", "sgn", f"p_{n}.*") for n in self.view.names}
        return _NewBound({n: self._base(at, n) for n in self.view.names}, log, after=after)

    def _fold(self, at: dict, src: _NewBound, batch_id: int) -> dict:
        """The past goes into the base and the changes into the view; both are new folders, the old ones stay for whoever reads them."""
        for n in self.view.names:
            columns = list(self.view.relation(n).columns)
            rows = src.base[n].select(*columns, signed.MULT).unionByName(src.updates[n].select(*columns, F.col("sgn").cast("bigint").alias(signed.MULT)))
            signed.consolidate(rows).write.mode("overwrite").parquet(f"{self.path}/base-{batch_id}/{n}")
        first = self.spark.read.parquet(f"{self.path}/{at['view']}")
        changes = self.spark.read.schema(first.schema).parquet(*(f"{self.path}/changes/batch={i}" for i in at["changes"]))
        signed.add(first, changes.select(*first.columns)).write.mode("overwrite").parquet(f"{self.path}/view-{batch_id}")
        return at | {"base": f"base-{batch_id}", "view": f"view-{batch_id}", "log": [], "changes": [], "folded": at["shown"]}

    def run(self, stream: DataFrame, checkpoint: str, trigger: dict | None = None) -> StreamingQuery:
        """availableNow by default; processingTime for a periodic policy."""
        self.start_view()
        return stream.writeStream.foreachBatch(self.apply).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def write_notifications(logs: dict[str, DataFrame], view: ViewSpec, path: str, files: int = 3) -> dict[str, str]:
    """A log as notification files in order; returns the relations' columns as schema text."""
    kinds = {n: ", ".join(f"{f.name}: {f.dataType.simpleString()}" for f in logs[n].schema if f.name not in ("seq", "sgn")) for n in view.names}
    rows = None
    for n in view.names:
        payload = [F.struct(*view.relation(n).columns).alias(f"p_{m}") if m == n else F.lit(None).cast(f"struct<{kinds[m]}>").alias(f"p_{m}") for m in view.names]
        part = logs[n].select("seq", F.lit(n).alias("rel"), F.col("sgn").cast("int").alias("sgn"), *payload)
        rows = part if rows is None else rows.unionByName(part)
    rows.repartitionByRange(files, "seq").write.mode("overwrite").parquet(path)
    return kinds


# ---- monitoring ----------------------------------------------------------------------------------------


def update_rate(stream: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """(window_start, rel, updates) by event time; batch or stream. Here, and only here, rows may come too late."""
    df = stream.withWatermark("ts", late) if stream.isStreaming else stream
    w = F.window("ts", window, slide) if slide else F.window("ts", window)
    return df.groupBy(w.alias("w"), "rel").agg(F.count("*").cast("bigint").alias("updates")).select(F.col("w.start").alias("window_start"), "rel", "updates")


def sessions(stream: DataFrame, gap: str = "10 minutes", late: str = "1 day") -> DataFrame:
    """(session_start, session_end, updates): bursts of updates."""
    df = stream.withWatermark("ts", late) if stream.isStreaming else stream
    return df.groupBy(F.session_window("ts", gap).alias("w")).agg(F.count("*").cast("bigint").alias("updates")).select(F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), "updates")


def starving(s: schedule.Schedule, patience: int) -> DataFrame:
    """(seq, since): updates at which nothing was installed for longer than `patience` updates; `maintain.patient` installs one by one there."""
    last = running_max(s.table(), seq_bucket("seq"), ["seq"], F.when(F.col("ev") == F.col("seq"), F.col("seq")), "_last")
    return last.withColumn("since", F.col("seq") - F.coalesce("_last", F.lit(0))).where(F.col("since") > patience).select("seq", "since")


def drain(query: StreamingQuery, seconds: int = 300, then: Callable[[], None] | None = None) -> None:
    query.awaitTermination(seconds)
    if then:
        then()
