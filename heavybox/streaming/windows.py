"""Placements over streams of events: densities by time windows, deduplication, state, boxes of closed windows."""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from heavybox.functions.geometry import tile_id
from heavybox.storage import drop_table, new_folder, save_table

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events as a file stream, with a zoned time that a watermark can follow."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files).parquet(f"{sf_dir}/events.parquet*")
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def with_points(events: DataFrame) -> DataFrame:
    """x: user, y: cents, w: props.k + 1."""
    w = F.get_json_object("props", "$.k").cast("bigint") + 1
    return events.select("event_id", "ts", "event_type", F.col("user_id").alias("x"), F.round(F.col("value") * 100).cast("bigint").alias("y"), w.alias("w"))


def tumbling_tiles(points: DataFrame, a: int, b: int, every: str = "1 day", late: str = "2 hours") -> DataFrame:
    """Tile weights of each window."""
    return points.withWatermark("ts", late).groupBy(F.window("ts", every).alias("win"), tile_id("x", a).alias("u"), tile_id("y", b).alias("v")).agg(F.sum("w").alias("w"), F.count("*").alias("n"))


def sliding_tiles(points: DataFrame, a: int, b: int, size: str = "1 day", step: str = "12 hours", late: str = "2 hours") -> DataFrame:
    return points.withWatermark("ts", late).groupBy(F.window("ts", size, step).alias("win"), tile_id("x", a).alias("u"), tile_id("y", b).alias("v")).agg(F.sum("w").alias("w"), F.count("*").alias("n"))


def session_weights(points: DataFrame, gap: str = "6 hours", late: str = "2 hours") -> DataFrame:
    """Weight of each user's sessions."""
    return points.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("win"), "x").agg(F.sum("w").alias("w"), F.count("*").alias("n"))


def deduplicated(points: DataFrame, late: str = "2 hours") -> DataFrame:
    """Each event once, as long as its copies come within the watermark; the state forgets older ids. Events behind
    the watermark are dropped: ``late`` has to span the stream's disorder."""
    return points.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def time_span(spark: SparkSession, sf_dir: str) -> str:
    """A delay that no order of the events' files exceeds."""
    seconds = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").agg(F.timestamp_diff("SECOND", F.min("ts"), F.max("ts"))).first()[0]
    return f"{(seconds or 0) + 1} seconds"


def run_to_table(stream: DataFrame, mode: str, keep: Callable[[DataFrame], DataFrame] | None = None, keys: Sequence[str] = (), schema: str | None = None) -> DataFrame:
    """Runs a stream over all that is there and returns what it wrote. Output and checkpoint lie in the shared folder.

    Each batch writes a folder of its own number, so a batch that is run again replaces what it wrote before; in
    complete mode the last batch is the result, and in update mode the last row of each of ``keys``.
    """
    spark = stream.sparkSession
    base = new_folder(spark, "stream")
    last = [-1]

    def write(batch: DataFrame, number: int) -> None:
        (keep(batch) if keep else batch).write.mode("overwrite").parquet(f"{base}/out/batch={number}")
        last[0] = number

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).foreachBatch(write).start()
    query.awaitTermination()
    where = f"{base}/out/batch={last[0]}" if mode == "complete" else f"{base}/out"
    schema = StructType.fromDDL(schema) if schema else keep(stream).schema if keep else stream.schema
    if mode != "update":
        return spark.read.schema(schema).parquet(where).select(*schema.names)
    told = spark.read.schema(StructType([*schema.fields, StructField("batch", LongType())])).parquet(where)
    rest = [c for c in schema.names if c not in keys]
    last_row = told.groupBy(*keys).agg(F.max(F.struct("batch", *rest)).alias("row"))
    return last_row.select(*keys, *(F.col(f"row.{c}").alias(c) for c in rest))


def window_boxes(points: DataFrame, a: int, b: int, every: str = "7 days", late: str = "2 hours") -> DataFrame:
    """The heaviest box of each window that has been seen, by micro-batches: (start, x0, y0, weight).

    The stream keeps the weight of each location and window; boxes are found by the batch engines.
    """
    from heavybox.operators.exact import exact_tiled

    located = points.withWatermark("ts", late).groupBy(F.window("ts", every).alias("win"), "x", "y").agg(F.sum("w").alias("w"), F.count("*").alias("n"))
    table = run_to_table(located, "complete")
    keyed = table.select(F.col("win.start").cast("timestamp_ntz").alias("start"), "x", "y", "w", "n").withColumn("pid", F.concat_ws("|", "x", "y"))
    return exact_tiled(keyed.withColumn("start", F.col("start").cast("string")), a, b, ["start"]).select("start", "x0", "y0", "weight")


def late_dropped(spark: SparkSession, sf_dir: str, late: str = "30 minutes", batches: int = 8) -> DataFrame:
    """Rows that a watermark drops, by micro-batches, if every 50th event arrives two hours late: batch, n, late.

    Events are cut by arrival into equal spans of time. Each span is added to a folder and the stream is taken up
    again from its checkpoint, so that a row is late if its time isn't behind the largest time of the spans before
    it, less the delay. The stateful operator counts the rows that it drops.
    """
    held = F.pmod("event_id", F.lit(50)) == 0
    e = spark.read.schema(EVENTS).parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    e = e.select("event_id", "ts", F.unix_micros(F.when(held, F.col("ts") + F.expr("interval 2 hours")).otherwise(F.col("ts"))).alias("arrival"))
    first, last = e.agg(F.min("arrival"), F.max("arrival")).first()
    base = new_folder(spark, "late")
    counts = []
    if first is not None:
        cut = F.least(F.floor((F.col("arrival") - first) * batches / (last - first + 1)), F.lit(batches - 1))
        for batch in range(batches):
            e.where(cut == batch).drop("arrival").write.mode("append").parquet(f"{base}/in")
            stream = deduplicated(spark.readStream.schema("event_id bigint, ts timestamp").parquet(f"{base}/in"), late)
            query = stream.writeStream.format("noop").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
            query.awaitTermination()
            done = query.recentProgress
            counts.append((batch, sum(p.numInputRows for p in done), sum(o.numRowsDroppedByWatermark for p in done for o in p.stateOperators)))
    return spark.createDataFrame(counts, "batch int, n bigint, late bigint")


def running_densities(points: DataFrame, a: int, b: int) -> DataFrame:
    """Cells of the four grids with their weights so far, as state that goes on: in update mode, for each grid and
    cell that a batch touches its current total, by a stateful operator with a state store."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    from heavybox.operators.grid import with_cells

    celled = with_cells(points.withColumn("u", tile_id("x", a)).withColumn("v", tile_id("y", b))).select(F.col("g").cast("int").alias("g"), "i", "j", "w")

    def step(key: tuple, batches, state: GroupState):
        total = (state.get[0] if state.exists else 0) + sum(int(b.w.sum()) for b in batches)
        state.update((total,))
        yield pd.DataFrame({"g": [key[0]], "i": [key[1]], "j": [key[2]], "w": [total]})

    return celled.groupBy("g", "i", "j").applyInPandasWithState(step, "g int, i bigint, j bigint, w bigint", "total bigint", "update", GroupStateTimeout.NoTimeout)


def cell_reservoirs(points: DataFrame, a: int, b: int, slots: int, seed: int = 1) -> DataFrame:
    """A weighted sample of each cell as state: ``slots`` independent slots, of which each holds the event with the
    largest log(u) / w of all that came, u being hashed from (seed, slot, event). In update mode, for each cell that a
    batch touches its slots as they are: g, i, j, slot, event_id. State is bounded by the cells times the slots."""
    import hashlib
    import math

    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    from heavybox.operators.grid import with_cells

    celled = with_cells(points.withColumn("u", tile_id("x", a)).withColumn("v", tile_id("y", b))).select(F.col("g").cast("int").alias("g"), "i", "j", "event_id", "w")

    def value(slot: int, event: int, w: int) -> float:
        text = f"{seed}|{slot}|{event}".encode()
        return math.log((int(hashlib.md5(text, usedforsecurity=False).hexdigest()[:12], 16) + 0.5) / (1 << 48)) / w

    def step(key: tuple, batches, state: GroupState):
        values, events = (list(x) for x in state.get) if state.exists else ([-math.inf] * slots, [-1] * slots)
        for batch in batches:
            for event, w in zip(batch.event_id.tolist(), batch.w.tolist(), strict=True):
                for k in range(slots):
                    v = value(k, event, w)
                    if (v, -event) > (values[k], -events[k]):
                        values[k], events[k] = v, event
        state.update((values, events))
        yield pd.DataFrame({"g": [key[0]] * slots, "i": [key[1]] * slots, "j": [key[2]] * slots, "slot": range(slots), "event_id": events})

    return celled.groupBy("g", "i", "j").applyInPandasWithState(
        step, "g int, i bigint, j bigint, slot int, event_id bigint", "value array<double>, event array<bigint>", "update", GroupStateTimeout.NoTimeout
    )


def evicted_cells(points: DataFrame, a: int, b: int, every: str = "1 day", late: str = "2 hours") -> DataFrame:
    """Tile weights of time windows, each told once, when the watermark passes its end; its state goes then. Event-time
    timers of a stateful operator: start (microseconds), u, v, w."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    keyed = points.withWatermark("ts", late).select("ts", F.window("ts", every).alias("win"), tile_id("x", a).alias("u"), tile_id("y", b).alias("v"), "w")
    keyed = keyed.select("ts", F.unix_micros("win.start").alias("start"), F.unix_micros("win.end").alias("finish"), "u", "v", "w")

    def step(key: tuple, batches, state: GroupState):
        if state.hasTimedOut:
            total = state.get[0]
            state.remove()
            yield pd.DataFrame({"start": [key[0]], "u": [key[2]], "v": [key[3]], "w": [total]})
            return
        total = (state.get[0] if state.exists else 0) + sum(int(batch.w.sum()) for batch in batches)
        state.update((total,))
        state.setTimeoutTimestamp(max(int(key[1]) // 1000, state.getCurrentWatermarkMs() + 1))

    return keyed.groupBy("start", "finish", "u", "v").applyInPandasWithState(step, "start bigint, u bigint, v bigint, w bigint", "total bigint", "append", GroupStateTimeout.EventTimeTimeout)


def closed_window_boxes(points: DataFrame, a: int, b: int, every: str = "7 days", late: str = "2 hours") -> DataFrame:
    """The heaviest box of each window that the watermark has closed, found by the four-grid method in each micro-batch
    as windows close: start, x0, y0, weight."""
    from heavybox.operators.approx import shifted_grid_sample

    located = points.withWatermark("ts", late).groupBy(F.window("ts", every).alias("win"), "x", "y").agg(F.sum("w").alias("w"), F.count("*").alias("n"))
    keyed = located.select(F.col("win.start").cast("timestamp_ntz").cast("string").alias("start"), "x", "y", "w", "n")

    def boxes(batch: DataFrame) -> DataFrame:
        # a table first: each job of the method would run the stream's state and shuffles again
        closed = save_table(batch.withColumn("pid", F.concat_ws("|", "x", "y")), "closed")
        found = shifted_grid_sample(closed, a, b, 1 << 40, by=["start"]).select("start", "x0", "y0", "weight")
        drop_table(closed)
        return found

    return run_to_table(keyed, "append", keep=boxes, schema="start string, x0 bigint, y0 bigint, weight bigint")


def purchases_after_views(events: DataFrame, others: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """Two streams of events: each purchase with the views of its user in the time before it. Both sides' watermarks
    and the bound on the times let the state of old rows go."""
    bought = events.where("event_type = 'purchase'").select(F.col("event_id").alias("bought"), "user_id", F.col("ts").alias("bought_at")).withWatermark("bought_at", late)
    seen = others.where("event_type = 'view'").select(F.col("event_id").alias("seen"), F.col("user_id").alias("seen_by"), F.col("ts").alias("seen_at")).withWatermark("seen_at", late)
    near = F.expr(f"user_id = seen_by and seen_at between bought_at - interval {within} and bought_at")
    return bought.join(seen, near).select("bought", "seen")


def dense_stream_join(points: DataFrame, dense: DataFrame, a: int, b: int) -> DataFrame:
    """Stream points that fall in dense cells (g, i, j) of a batch's grid: a stream-static semi-join."""
    from heavybox.operators.grid import with_cells

    celled = with_cells(points.withColumn("u", tile_id("x", a)).withColumn("v", tile_id("y", b)))
    return celled.join(dense.select("g", "i", "j"), ["g", "i", "j"]).select("event_id", "g", "i", "j")


def register(add) -> None:
    start = "cast(win.start as timestamp_ntz) as start"
    points = lambda s, d: with_points(read_events(s, d))
    sql = "(select event_id, ts, event_type, user_id as x, cast(round(value*100) as bigint) as y, cast(json_extract(props,'$.k') as bigint)+1 as w from events)"
    tile = lambda c, p: f"((({c}) - ((({c}) % {p}) + {p}) % {p}) // {p} + case when ((({c}) % {p}) + {p}) % {p} > 0 then 1 else 0 end)"
    uv = f"{tile('x', 10)} as u, {tile('y', 2000)} as v"
    add("st_tumbling_cells", lambda s, d: run_to_table(tumbling_tiles(points(s, d), 10, 2000), "complete").selectExpr(start, "u", "v", "w", "n"),
        f"select time_bucket(interval 1 day, ts) as start, {uv}, cast(sum(w) as bigint) as w, count(*) as n from {sql} group by all")
    add("st_sliding_cells", lambda s, d: run_to_table(sliding_tiles(points(s, d), 10, 2000), "complete").selectExpr(start, "u", "v", "w", "n"),
        f"select start, {uv}, cast(sum(w) as bigint) as w, count(*) as n from {sql} cross join (values (0), (1)) k(k), lateral (select time_bucket(interval 12 hours, ts) - k.k * interval 12 hours as start) group by all")
    add("st_session_cells", lambda s, d: run_to_table(session_weights(points(s, d)), "complete").selectExpr(start, "x", "w", "n"),
        f"""with e as (select *, case when ts >= lag(ts) over (partition by x order by ts) + interval 6 hours or lag(ts) over (partition by x order by ts) is null then 1 else 0 end as new from {sql}),
            g as (select *, sum(new) over (partition by x order by ts rows unbounded preceding) as k from e)
            select min(ts) as start, x, cast(sum(w) as bigint) as w, count(*) as n from g group by x, k""")  # fmt: skip
    add("st_dedup", lambda s, d: run_to_table(deduplicated(points(s, d).union(points(s, d)), time_span(s, d)), "append").select("event_id", "x", "y", "w"), f"select event_id, x, y, w from {sql}")
    # batches are spans of arrival, a row is late if it isn't behind the largest time of the spans before, less the delay
    add("st_late_dropped", late_dropped,
        """with e as (select epoch_us(ts) as t, epoch_us(ts) + case when event_id % 50 = 0 then 7200000000 else 0 end as arrival from events),
            z as (select min(arrival) as a, max(arrival) as b from e), p as (select *, least(cast(floor((arrival - a) * 8 / (b - a + 1)) as int), 7) as batch from e, z),
            m as (select batch, max(t) as top from p group by batch), w as (select batch, max(top) over (order by batch rows between unbounded preceding and 1 preceding) as before from m)
            select p.batch, count(*) as n, count(*) filter (t // 1000 <= before // 1000 - 1800000) as late from p join w on p.batch = w.batch group by p.batch""")  # fmt: skip
    from heavybox import oracles as O  # noqa: N812

    week = f"select cast(time_bucket(interval 7 days, ts, timestamp '1970-01-01') as varchar) as start, x, y, cast(sum(w) as bigint) as w, count(*) as n from {sql} group by 1, 2, 3"
    add("st_window_box", lambda s, d: window_boxes(points(s, d), 10, 2000), f"select start, x0, y0, weight from ({O.best(week, 10, 2000, ('start',))})")
    cells = f"""select g, cast(case when g in (1, 2) then floor(u / 2.0) else floor((u + 1) / 2.0) end as bigint) as i,
        cast(case when g in (2, 3) then floor(v / 2.0) else floor((v + 1) / 2.0) end as bigint) as j, event_id, w from (select {uv}, * from {sql}) cross join (values (0), (1), (2), (3)) k(g)"""
    add("st_running_densities", lambda s, d: run_to_table(running_densities(points(s, d), 10, 2000), "update", keys=["g", "i", "j"]), f"select g, i, j, cast(sum(w) as bigint) as w from ({cells}) group by g, i, j")

    def joined(spark: SparkSession, d: str) -> DataFrame:
        from heavybox.operators.grid import cell_weights, dense_cells
        from heavybox.sources.points import load_points

        dense = dense_cells(cell_weights(load_points(spark, d, "events_uv"), 10, 2000))
        return run_to_table(dense_stream_join(points(spark, d), dense, 10, 2000), "append").withColumn("g", F.col("g").cast("int"))

    add("st_join_dense", joined, f"""with c as ({cells}), w as (select g, i, j, count(*) as n from c group by g, i, j), t as (select *, max(n) over (partition by g) as t from w)
        select event_id, g, i, j from c join (select g, i, j from t where 4 * n >= t) using (g, i, j)""")  # fmt: skip

    slots = 3
    value = f"ln((cast('0x' || substr(md5('1|' || k || '|' || event_id), 1, 12) as bigint) + 0.5) / {1 << 48}) / w"
    add("st_cell_reservoirs", lambda s, d: run_to_table(cell_reservoirs(points(s, d), 10, 2000, slots), "update", keys=["g", "i", "j", "slot"]),
        f"""select g, i, j, cast(k as int) as slot, event_id from ({cells}) cross join range({slots}) t(k)
            qualify row_number() over (partition by g, i, j, k order by {value} desc, event_id) = 1""")  # fmt: skip
    closed = "(select epoch_us(max(ts)) // 1000 - 7200000 from events)"
    add("st_evicted_cells", lambda s, d: run_to_table(evicted_cells(points(s, d), 10, 2000), "append"),
        f"""select epoch_us(start) as start, u, v, w from (select time_bucket(interval 1 day, ts) as start, {uv}, cast(sum(w) as bigint) as w from {sql} group by 1, 2, 3)
            where epoch_us(start + interval 1 day) // 1000 <= {closed}""")  # fmt: skip
    add("st_closed_window_box", lambda s, d: closed_window_boxes(points(s, d), 10, 2000),
        f"select start, x0, y0, weight from ({O.best(week, 10, 2000, ('start',))}) where epoch_us(cast(start as timestamp) + interval 7 days) // 1000 <= {closed}")
    span = lambda s, d: time_span(s, d)
    add("st_stream_join", lambda s, d: run_to_table(purchases_after_views(read_events(s, d), read_events(s, d), late=span(s, d)), "append"),
        """select p.event_id as bought, v.event_id as seen from events p join events v on p.user_id = v.user_id and p.event_type = 'purchase' and v.event_type = 'view'
           and v.ts between p.ts - interval 1 hour and p.ts""")  # fmt: skip
