"""Drawing actions and events as streams; each has a batch twin in SQL.

Every query runs on whatever is there and ends (availableNow), so that it can be compared;
a service would leave the trigger out.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import asdict, dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from ..model import Action, Pattern, PatternEdge, drawing
from ..plans.oracles import match_sql
from ..plans.session import Session
from ..plans.workloads import template
from ..sources.graphs import graph
from ..sources.tables import SCHEMAS, table
from ..store import Store

KINDS = {"signup": "vertex", "view": "vertex", "click": "edge", "error": "bounds", "purchase": "run"}


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files."""
    return spark.readStream.schema(SCHEMAS["events"]).option("pathGlobFilter", "events.parquet").parquet(sf_dir)


def settle(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream to the end of its input and returns what it has written."""
    spark, name = stream.sparkSession, f"out_{uuid.uuid4().hex}"
    where = Store(spark).root
    if mode == "append":
        query = stream.writeStream.outputMode(mode).format("parquet").option("path", f"{where}/{name}").option("checkpointLocation", f"{where}/{name}-state").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{where}/{name}")
    latest: list[DataFrame] = []
    store = Store(spark)

    def keep(rows: DataFrame, batch: int) -> None:
        latest[:] = [store.save(rows, f"batch-{batch}")]

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{where}/{name}-state").trigger(availableNow=True).start()
    query.awaitTermination()
    return latest[0]


def stream_tumbling(spark, sf_dir):
    """Events per day and type, kept up to date."""
    found = events(spark, sf_dir).groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return settle(found, "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def stream_sliding(spark, sf_dir):
    """Events of the last two days, each day."""
    found = events(spark, sf_dir).groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return settle(found, "complete").select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


def stream_session(spark, sf_dir):
    """Spells of a user's activity without a gap of 12 hours."""
    found = events(spark, sf_dir).groupBy(F.session_window("ts", "12 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return settle(found, "complete").select("user_id", F.unix_micros("w.start").alias("start"), "n")


def stream_static_join(spark, sf_dir):
    """Events with the drawing action that their type stands for."""
    kinds = spark.createDataFrame(list(KINDS.items()), "event_type string, kind string")
    return settle(events(spark, sf_dir).join(F.broadcast(kinds), "event_type").select("event_id", "kind"))


def stream_dedup(spark, sf_dir):
    """Each event once, however often it is delivered; what is older than the watermark leaves the state."""
    twice = events(spark, sf_dir).unionByName(events(spark, sf_dir))
    seen = twice.withWatermark("ts", "1 hour").dropDuplicates(["event_id", "ts"])
    return settle(seen.select("event_id", "user_id", "event_type"))


def stream_interval_join(spark, sf_dir):
    """Clicks with the same user's purchases in the hour after."""
    e = events(spark, sf_dir).select("event_id", "user_id", "event_type", "ts").withWatermark("ts", "1 hour")
    clicks = e.where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"))
    buys = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    return settle(clicks.join(buys, F.expr("u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL 1 HOUR")).select("click", "purchase"))


def stream_late(spark, sf_dir):
    """Daily counts that close once the watermark has passed; what is later is dropped, and the last day stays open."""
    found = events(spark, sf_dir).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return settle(found).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "n")


class PatternState(StatefulProcessor):
    """Counts each user's drawing actions since the last Run, and how many Runs there were."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("drawn", "vertices int, edges int, runs int")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        vertices, edges, runs = self.state.get() if self.state.exists() else (0, 0, 0)
        every = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        for kind in every["kind"]:
            if kind == "run":
                vertices, edges, runs = 0, 0, runs + 1
            elif kind == "vertex":
                vertices += 1
            elif kind == "edge" and vertices >= 2:
                edges += 1
        self.state.update((vertices, edges, runs))
        yield pd.DataFrame({"user_id": [key[0]], "vertices": [vertices], "edges": [edges], "runs": [runs]})

    def close(self) -> None:
        pass


def action_rows(rows: DataFrame) -> DataFrame:
    kind = F.create_map(*[F.lit(x) for pair in KINDS.items() for x in pair])
    return rows.select("user_id", "ts", "event_id", F.element_at(kind, F.col("event_type")).alias("kind"))


def pattern_state(stream: DataFrame) -> DataFrame:
    """The drawing state of each user after each batch; needs the RocksDB state store."""
    return action_rows(stream).groupBy("user_id").transformWithStateInPandas(PatternState(), "user_id long, vertices int, edges int, runs int", "Update", "None")


def stream_sessions(spark, sf_dir):
    """Actions of each user in order, numbered from 0, batch by batch."""
    store, parts = Store(spark), []

    def keep(rows: DataFrame, batch: int) -> None:
        parts.append(store.save(action_rows(rows), f"actions-{batch}"))

    events(spark, sf_dir).writeStream.foreachBatch(keep).option("checkpointLocation", f"{store.root}-state").trigger(availableNow=True).start().awaitTermination()
    out = parts[0]
    for more in parts[1:]:
        out = out.unionByName(more)
    return out.selectExpr("user_id", "row_number() over (partition by user_id order by ts, event_id) - 1 as seq", "kind")


def stream_pattern_state(spark, sf_dir):
    """What each user has drawn since the last Run, after all events."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    return settle(pattern_state(events(spark, sf_dir)), "update")


@dataclass
class Drawing:
    """A user's legal drawing so far: vertices in order, edges between free pairs, one Run."""

    labels: tuple[str, ...]
    most: int = 4
    pattern: Pattern = field(default_factory=Pattern)
    done: bool = False

    def step(self, kind: str | None) -> Action | None:
        """The action that an event of this kind stands for, or None where it would be illegal."""
        n, edges = len(self.pattern.labels), self.pattern.edges
        if self.done:
            return None
        if kind == "vertex" and n < self.most:
            label = self.labels[n % len(self.labels)]
            self.pattern = Pattern({**self.pattern.labels, n + 1: label}, edges)
            return Action("vertex", q=n + 1, label=label)
        if kind == "edge" and n >= 2:
            taken = {frozenset((x.qi, x.qj)) for x in edges}
            free = next(((i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1) if frozenset((i, j)) not in taken), None)
            if free:
                edge = PatternEdge(len(edges) + 1, *free, 1, 1 + len(edges) % 2)
                self.pattern = Pattern(self.pattern.labels, (*edges, edge))
                return Action("edge", e=edge.e, qi=edge.qi, qj=edge.qj, upper=edge.upper)
        if kind == "bounds" and edges:
            self.pattern = self.pattern.bounds({edges[-1].e: (1, 2)})
            return Action("bounds", e=edges[-1].e, lower=1, upper=2)
        if kind == "run" and edges and len(self.pattern.components()) == 1:
            self.done = True
            return Action("run")
        return None


ACTION = "user_id long, seq int, kind string, q int, label string, e int, qi int, qj int, lower int, upper int"


def user_actions(rows: DataFrame, labels: tuple[str, ...] = ("N0", "N1", "N2"), most: int = 4) -> DataFrame:
    """The legal drawing actions of every user, from all of their events up to the first Run that may be pressed.

    rows: (user_id, ts, event_id, kind).  Each user's rows lie sorted in one partition and
    pass as a stream; what is kept of a user is the drawing, however many events there are.
    Null users are one user.
    """

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        user, drawing, seq = object(), None, 0
        for batch in batches:
            out = []
            for who, kind in zip(batch["user_id"].tolist(), batch["kind"].tolist(), strict=True):
                who = None if who is None or who != who else int(who)
                if drawing is None or who != user:
                    user, drawing, seq = who, Drawing(labels, most), 0
                action = drawing.step(kind)
                if action:
                    out.append((who, seq, *asdict(action).values()))
                    seq += 1
            names = [c.split()[0] for c in ACTION.split(", ")]
            frame = pd.DataFrame(out, columns=names)
            yield frame.astype({c: "Int64" if c == "user_id" else "Int32" for c in names if c not in ("kind", "label")})

    ordered = rows.repartition("user_id").sortWithinPartitions("user_id", "ts", "event_id")
    return ordered.select("user_id", "kind").mapInPandas(run, ACTION)


def as_actions(rows: list) -> list[Action]:
    """Action rows, in order, as actions."""
    names = ("kind", "q", "label", "e", "qi", "qj", "lower", "upper")
    return [Action(**{n: r[n] for n in names}) for r in rows]


def user_drawings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, seq, kind, q, label, e, qi, qj, lower, upper): every user of `events` as a drawing session."""
    return user_actions(action_rows(table(spark, sf_dir, "events")))


def user_matches(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(user_id, actions, matches) of every user: the session of their drawing, run to its matches.

    Users who end with the same pattern share a session; there are few different patterns of
    so few vertices.  matches is null for users who never come to Run.
    """
    store = Store(spark)
    steps = store.save(user_drawings(spark, sf_dir), "drawings")
    one = F.struct("seq", "kind", "q", "label", "e", "qi", "qj", "lower", "upper")
    users = store.save(steps.groupBy("user_id").agg(F.sort_array(F.collect_list(one)).alias("script")), "scripts")
    every = table(spark, sf_dir, "events").select("user_id").distinct()
    last = F.transform(F.filter("script", lambda a: a["kind"].isin("vertex", "edge")), lambda a: F.struct(a["kind"], a["label"], a["qi"], a["qj"], a["upper"]))
    moved = F.filter("script", lambda a: a["kind"] == "bounds")
    ran = users.where(F.element_at("script", -1)["kind"] == "run")
    ran = ran.withColumn("key", F.xxhash64(F.to_json(F.array_sort(last)), F.to_json(F.array_distinct(F.transform(moved, lambda a: a["e"])))))
    found = []
    for row in ran.groupBy("key").agg(F.first("script").alias("script")).toLocalIterator():
        session = Session(graph(spark, sf_dir, "copurchase"), store, "park_idle")
        for action in as_actions(row["script"]):
            out = session.apply(action)
        found.append((row["key"], out.count()))
    counts = spark.createDataFrame(found, "key long, matches long")
    keys = ran.select("user_id", "key").join(F.broadcast(counts), "key").select(F.col("user_id").alias("who"), "matches")
    known = users.join(keys, F.col("user_id").eqNullSafe(F.col("who")), "left").select("user_id", F.size("script").cast("long").alias("actions"), "matches")
    return every.join(known, every["user_id"].eqNullSafe(known["user_id"]), "left").select(every["user_id"], F.coalesce("actions", F.lit(0)).cast("long").alias("actions"), "matches")


def drive(actions: DataFrame, session: Session) -> DataFrame | None:
    """A stream of one session's actions (seq, kind, ...) through Session.apply, batch by batch; what Run returns."""
    results: list[DataFrame] = []
    backlog = {"n": 0}
    session.pending = lambda: backlog["n"] > 0

    def handle(rows: DataFrame, batch: int) -> None:
        steps = as_actions(rows.orderBy("seq").collect())  # a user's drawing steps
        for i, action in enumerate(steps):
            backlog["n"] = len(steps) - i - 1
            out = session.apply(action)
            if out is not None:
                results.append(out)

    where = f"{session.store.root}/drive-{uuid.uuid4().hex}"
    actions.writeStream.foreachBatch(handle).option("checkpointLocation", where).trigger(availableNow=True).start().awaitTermination()
    return results[-1] if results else None


def stream_drawing(spark, sf_dir):
    """The triangle, drawn by a stream that brings one action in each batch."""
    store = Store(spark)
    rows = [(0, i, *asdict(a).values()) for i, a in enumerate(drawing(template("T1")))]
    folder = f"{store.root}/actions"
    for row in rows:
        spark.createDataFrame([row], ACTION).coalesce(1).write.mode("append").parquet(folder)
    stream = spark.readStream.schema(ACTION).option("maxFilesPerTrigger", 1).parquet(folder)
    return drive(stream, Session(graph(spark, sf_dir, "copurchase"), store, "park_idle"))


_DAY = "date_trunc('day', ts)"
_STATE = (
    "WITH k AS (SELECT user_id, ts, event_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS i FROM events), "
    "l AS (SELECT user_id, coalesce(max(CASE WHEN event_type = 'purchase' THEN i END), 0) AS last, count(CASE WHEN event_type = 'purchase' THEN 1 END) AS runs FROM k GROUP BY user_id), "
    "s AS (SELECT k.user_id, event_type, sum(CASE WHEN event_type IN ('signup', 'view') THEN 1 ELSE 0 END) OVER (PARTITION BY k.user_id ORDER BY i) AS seen FROM k JOIN l USING (user_id) WHERE i > last) "
    "SELECT l.user_id, CAST(count(CASE WHEN event_type IN ('signup', 'view') THEN 1 END) AS INTEGER) AS vertices, CAST(count(CASE WHEN event_type = 'click' AND seen >= 2 THEN 1 END) AS INTEGER) AS edges, CAST(max(runs) AS INTEGER) AS runs FROM l LEFT JOIN s USING (user_id) GROUP BY l.user_id"
)
STREAM_CASES = {
    "stream_tumbling": (stream_tumbling, f"SELECT strftime({_DAY}, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
    "stream_sliding": (stream_sliding, f"SELECT strftime(d, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT {_DAY} AS d FROM events UNION ALL SELECT {_DAY} - INTERVAL 1 DAY FROM events) GROUP BY 1"),
    "stream_session": (stream_session, "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR > ts THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(epoch_us(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k"),
    "stream_static_join": (stream_static_join, "SELECT event_id, kind FROM events JOIN (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in KINDS.items()) + ") t(event_type, kind) USING (event_type)"),
    "stream_dedup": (stream_dedup, "SELECT event_id, user_id, event_type FROM events"),
    "stream_pattern_state": (stream_pattern_state, _STATE),
    "stream_drawing": (stream_drawing, match_sql("copurchase", template("T1"))),
    "user_drawings": (user_drawings, None),
    "user_matches": (user_matches, None),
    "stream_interval_join": (stream_interval_join, "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'"),
    "stream_sessions": (stream_sessions, "SELECT user_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS seq, kind FROM events JOIN (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in KINDS.items()) + ") t(event_type, kind) USING (event_type)"),
    "stream_late": (stream_late, None),
}
