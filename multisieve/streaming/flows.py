"""Stream matching across packet borders, and windowed alerts."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from multisieve.operators.scan import expand

UNNUMBERED = 1 << 62
STATE = "tail binary, consumed long, expected long, waiting binary"


def flow_step(plan, state: tuple | None, packets: list[tuple[int, bytes]], flush: bool = False, repeats: bool = False):
    """Advance one flow by its packets: (new state, [(pid, start, len)]).

    Packets wait until the sequence number before theirs has come; with ``flush`` the rest
    is taken as it is, gaps closed up. Of packets that repeat a number the first counts, as
    of packets sent again; with ``repeats`` all count, one behind the other in the order
    they came, and one that comes in a later step than its number is taken where it comes.
    Only matches that end in new bytes are reported, so none twice.
    """
    tail, consumed, expected, waiting = state or (b"", 0, 0, {})
    waiting = {seq: list(bodies) for seq, bodies in waiting.items()}
    fresh = []
    for seq, body in packets:
        if seq < expected:
            fresh += [body] if repeats else []
        elif seq not in waiting:
            waiting[seq] = [body]
        elif repeats:
            waiting[seq].append(body)
    while waiting and (expected in waiting or flush):
        seq = expected if expected in waiting else min(waiting)
        fresh += waiting.pop(seq)
        expected = seq + 1
    new = b"".join(fresh)
    out = []
    if new:
        text = tail + new
        _, start, pid, size = expand(plan.patterns, *plan.scan(np.frombuffer(text, dtype=np.uint8), np.array([0, len(text)])))
        ends_new = start + size > len(tail)
        out = [(int(p), int(s) + consumed - len(tail), int(n)) for p, s, n in zip(pid[ends_new], start[ends_new], size[ends_new], strict=True)]
        consumed += len(new)
        keep = max(0, plan.patterns.longest - 1)
        tail = text[len(text) - keep :] if keep and len(text) > keep else (text if keep else b"")
    return (tail, consumed, expected, waiting), out


def _pack(waiting: dict[int, list[bytes]]) -> bytes:
    return b"".join(int(k).to_bytes(8, "big", signed=True) + len(v).to_bytes(8, "big") + v for k, vs in sorted(waiting.items()) for v in vs)


def _unpack(raw: bytes) -> dict[int, list[bytes]]:
    out: dict[int, list[bytes]] = {}
    at = 0
    while at < len(raw):
        seq, n = int.from_bytes(raw[at : at + 8], "big", signed=True), int.from_bytes(raw[at + 8 : at + 16], "big")
        out.setdefault(seq, []).append(bytes(raw[at + 16 : at + 16 + n]))
        at += 16 + n
    return out


def find_all_stream(packets: DataFrame, plan, flow: str, seq: str, text: str, timeout_ms: int | None = 600_000, repeats: bool = False, most_waiting: int = 1 << 24) -> DataFrame:
    """flow, pid, start (byte in the flow), len over a stream of packets.

    State per flow is the last bytes a match may begin in, its place, and packets that came
    early. A flow that is silent for ``timeout_ms`` gives up its gaps and goes on from there
    (so does one first seen in its middle); silent once more with nothing waiting, it is
    forgotten. Waiting packets of more than ``most_waiting`` bytes are taken without their
    gaps. Without a timeout packets behind a gap wait on; ``find_all_available`` takes them
    at the end.
    A packet without a number counts as last.
    """
    shared = packets.sparkSession.sparkContext.broadcast(plan)
    schema = f"`{flow}` {packets.schema[flow].dataType.simpleString()}, pid long, start long, len int"

    limit = GroupStateTimeout.NoTimeout if timeout_ms is None else GroupStateTimeout.ProcessingTimeTimeout

    def step(key, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        old = None
        if state.exists:
            tail, consumed, expected, waiting = state.get
            old = (bytes(tail), consumed, expected, _unpack(bytes(waiting)))
        got = []
        for frame in frames:
            got += [(int(s), t.encode() if isinstance(t, str) else bytes(t or b"")) for s, t in zip(frame["flow_seq"], frame["flow_text"], strict=True)]
        idle = state.hasTimedOut and not (old and old[3])
        new, found = flow_step(shared.value, old, sorted(got, key=lambda x: x[0]), flush=state.hasTimedOut, repeats=repeats)
        if sum(len(x) for bodies in new[3].values() for x in bodies) > most_waiting:
            new, more = flow_step(shared.value, new, [], flush=True, repeats=repeats)
            found += more
        if idle:
            state.remove()
        else:
            state.update((new[0], new[1], new[2], _pack(new[3])))
            if timeout_ms is not None:
                state.setTimeoutDuration(timeout_ms)
        if found:
            yield pd.DataFrame([(key[0], *m) for m in found], columns=[flow, "pid", "start", "len"])

    return (
        packets.select(F.col(flow), F.coalesce(F.col(seq).cast("long"), F.lit(UNNUMBERED)).alias("flow_seq"), F.col(text).alias("flow_text"))
        .groupBy(flow)
        .applyInPandasWithState(step, schema, STATE, "append", limit)
    )


def alerts(matches: DataFrame, time: str, by: list[str], *, window: str | None = None, slide: str | None = None, gap: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Counts of alerts in tumbling, sliding or session windows, with a watermark."""
    frame = F.session_window(time, gap) if gap else F.window(time, window, slide) if slide else F.window(time, window)
    counted = matches.withWatermark(time, late) if matches.isStreaming else matches
    return counted.groupBy(frame.alias("w"), *by).agg(F.count(F.lit(1)).alias("alerts")).select(F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), *by, "alerts")


def find_all_available(packets: DataFrame, plan, flow: str, seq: str, text: str, name: str) -> DataFrame:
    """find_all_stream over what is there, all of it: no gap holds packets back, none is dropped.

    When the input ends, the state that is left is read once more and its packets are taken
    in order. Packets that repeat a number are one behind the other.
    """
    spark: SparkSession = packets.sparkSession
    found = find_all_stream(packets, plan, flow, seq, text, timeout_ms=None, repeats=True)
    path = shared_folder(spark, name)
    now = run_available(found, name, checkpoint=path)
    state = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{path}/state/0")
    if not state.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(state):
        return now
    left = spark.read.format("statestore").load(path)
    left = left.select(F.col("key").getField(left.schema["key"].dataType.names[0]).alias(flow), "value.groupState.*").filter(F.octet_length("waiting") > 0)
    shared = spark.sparkContext.broadcast(plan)

    def flush(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for k, tail, consumed, expected, waiting in zip(frame[flow], frame["tail"], frame["consumed"], frame["expected"], frame["waiting"], strict=True):
                _, rest = flow_step(shared.value, (bytes(tail), int(consumed), int(expected), _unpack(bytes(waiting))), [], flush=True)
                if rest:
                    yield pd.DataFrame([(k, *m) for m in rest], columns=[flow, "pid", "start", "len"])

    return now.union(left.mapInPandas(flush, found.schema))


def shared_folder(spark: SparkSession, name: str) -> str:
    """A fresh folder that driver and executors share; a local one only on a single machine."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = "file://" + tempfile.mkdtemp(prefix="multisieve-")
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def run_available(stream: DataFrame, name: str, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Run a stream over what is there; its rows are written by batch and read back.

    In mode complete the last batch holds the whole result. Nothing passes the driver.
    """
    spark: SparkSession = stream.sparkSession
    path = shared_folder(spark, name)
    done: list[int] = []

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/rows/{number}")
        done.append(number)

    options = stream.writeStream.foreachBatch(write).outputMode(mode).trigger(availableNow=True)
    options.option("checkpointLocation", checkpoint or f"{path}/checkpoint").start().awaitTermination()
    read = done[-1:] if mode == "complete" else done
    schema = stream.schema
    return spark.read.schema(schema).parquet(*(f"{path}/rows/{n}" for n in read)) if read else spark.createDataFrame([], schema)


def for_each_batch(stream: DataFrame, path: str, checkpoint: str):
    """Idempotent Parquet sink: each micro-batch owns the folder of its number."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
