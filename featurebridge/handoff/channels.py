"""Channel hand-off: the tasks of a plan's last stage send Arrow blocks over sockets to the partitions of a data source.

The n producers are the plan's own last tasks, coalesced without an exchange.  They register with the coordinator, which launches
the learner's job with the name and arguments that they pass on, and matches both sides.  Each producer deals its blocks to its
consumers in turn.  Both ends of a channel have a buffer of so many bytes; the send side overflows to a local file or waits.

A producer ends its channels only when all its consumers have taken everything, so the consumers of one producer end together.
If either end or the link fails before, the producer and all its consumers fail and run again as one unit: their tasks are
retried by Spark, register anew and are matched anew, and no other group is touched.  A consumer that is lost after its group
has ended, or a task that fails too often, fails the whole hand-off, which ``recover`` runs again.
"""

from __future__ import annotations

import os
import socket
import struct
import tempfile
import threading
import time
from collections import deque
from collections.abc import Iterator, Mapping
from dataclasses import dataclass
from typing import NamedTuple

import pyarrow as pa
from pyspark import StorageLevel, TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

from .coordinator import Coordinator, ask, own_host

STATS = "producer int, channel int, n_rows long, blocks long, sent_bytes long, spilled_bytes long, blocked_ms long, is_local boolean, attempt int"
_END, _READY = struct.pack("<q", -1), b"+"


@dataclass(frozen=True)
class HandoffSpec:
    """n producers, k consumers each (or m in all); blocks of ``block_rows``; buffers of ``send_bytes`` and ``recv_bytes`` a channel.

    A block larger than a buffer passes alone.  spill: ``disk`` (a full send buffer overflows to a local file, so a slow consumer
    does not stop its producer) or ``block``.  ``wait_s`` bounds the wait for registrations and connections, not the transfer.
    """

    n: int = 2
    k: int = 2
    m: int | None = None
    block_rows: int = 4096
    send_bytes: int = 1 << 20
    recv_bytes: int = 1 << 20
    spill: str = "disk"
    wait_s: float = 60.0
    receive_delay_s: float = 0.0

    @property
    def consumers(self) -> int:
        return self.m or self.n * self.k

    @classmethod
    def fitting(cls, spark: SparkSession, **more: object) -> HandoffSpec:
        """The widest of a few shapes for which both sides have slots at once."""
        slots = spark.sparkContext.defaultParallelism
        for n, k in ((2, 2), (1, 2), (1, 1)):
            if n + n * k <= slots:
                return cls(n=n, k=k, **more)
        raise ValueError(f"a hand-off over channels needs 2 slots at least; there is {slots}")


class Handoff(NamedTuple):
    """What a hand-off leaves: the consumers' rows, persisted; statistics of the channels; the learner's result, if one was named."""

    rows: DataFrame
    stats: list
    learned: DataFrame | None = None


class BlockQueue:
    """Blocks in order, at most ``limit`` bytes of them in memory (or one block); what is over waits, or goes to a local file.

    ``spilled`` counts the bytes that went to the file, ``waited`` the seconds that putting took for want of room.  ``fail`` ends
    both sides with an error.
    """

    def __init__(self, limit: int, spill: bool):
        self.limit, self.spill, self.held, self.items = limit, spill, 0, deque()
        self.file, self.pending, self.read_at, self.spilled, self.waited = None, 0, 0, 0, 0.0
        self.closed, self.failed, self.change = False, None, threading.Condition()

    def _room(self, block: bytes) -> bool:
        return not self.pending and (not self.items or self.held + len(block) <= self.limit)

    def _check(self) -> None:
        if self.failed:
            raise self.failed

    def put(self, block: bytes) -> None:
        with self.change:
            self._check()
            if not self._room(block):
                if self.spill:
                    self.file = self.file or tempfile.TemporaryFile()
                    self.file.seek(0, os.SEEK_END)
                    self.file.write(struct.pack("<q", len(block)) + block)
                    self.pending, self.spilled = self.pending + 1, self.spilled + len(block)
                    self.change.notify_all()
                    return
                began = time.monotonic()
                self.change.wait_for(lambda: self.failed or self._room(block))
                self.waited += time.monotonic() - began
                self._check()
            self.items.append(block)
            self.held += len(block)
            self.change.notify_all()

    def get(self) -> bytes | None:
        """The oldest block (those in the file are younger than those in memory); None after the last."""
        with self.change:
            self.change.wait_for(lambda: self.failed or self.items or self.pending or self.closed)
            self._check()
            if self.items:
                block = self.items.popleft()
                self.held -= len(block)
                self.change.notify_all()
                return block
            if not self.pending:
                return None
            self.file.seek(self.read_at)
            size = struct.unpack("<q", self.file.read(8))[0]
            block = self.file.read(size)
            self.read_at, self.pending = self.read_at + 8 + size, self.pending - 1
            return block

    def close(self) -> None:
        with self.change:
            self.closed = True
            self.change.notify_all()

    def fail(self, error: BaseException) -> None:
        with self.change:
            self.failed = error
            self.change.notify_all()


class Channel:
    """One connection's send side: its buffer and a thread that sends in order."""

    def __init__(self, to: tuple[str, int], spec: HandoffSpec):
        self.socket = socket.create_connection(tuple(to), timeout=spec.wait_s)
        self.socket.settimeout(None)  # a slow consumer may take its time
        self.socket.setsockopt(socket.SOL_SOCKET, socket.SO_SNDBUF, spec.send_bytes)  # the system's own buffers are to be no larger
        self.buffer = BlockQueue(spec.send_bytes, spec.spill == "disk")
        self.rows = self.blocks = self.sent = 0
        self.thread = threading.Thread(target=self._send, daemon=True)
        self.thread.start()

    def put(self, block: bytes, rows: int) -> None:
        self.buffer.put(block)
        self.rows, self.blocks, self.sent = self.rows + rows, self.blocks + 1, self.sent + len(block)

    def _send(self) -> None:
        try:
            while (block := self.buffer.get()) is not None:
                self.socket.sendall(struct.pack("<q", len(block)) + block)
        except BaseException as e:  # noqa: BLE001  handed to the producer by put() or drain()
            self.buffer.fail(e)

    def drain(self) -> None:
        """Wait until the consumer has taken all that was put."""
        self.buffer.close()
        self.thread.join()
        if self.buffer.failed:
            raise self.buffer.failed
        self.socket.sendall(struct.pack("<q", 0))
        if self.socket.recv(1) != _READY:
            raise ConnectionError("the consumer went away before the end")

    def end(self) -> None:
        self.socket.sendall(_END)


def _ipc(batch: pa.RecordBatch) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema) as w:
        w.write_batch(batch)
    return sink.getvalue().to_pybytes()


class ChannelReader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.address = (options["host"], int(options["port"]))
        self.m, self.wait_s, self.delay, self.limit = int(options["m"]), float(options["wait_s"]), float(options["delay"]), int(options["recv_bytes"])

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.m)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        """Listen, register, take the producer's connection, and read blocks to the end mark; a broken link raises."""
        with socket.create_server(("", 0)) as server:
            server.settimeout(1.0)
            server.setsockopt(socket.SOL_SOCKET, socket.SO_RCVBUF, self.limit)
            host, port = own_host(self.address), server.getsockname()[1]
            ask(self.address, self.wait_s, what="consumer", split=partition.value, host=host, port=port)
            while True:
                try:
                    link, _ = server.accept()
                    break
                except TimeoutError:  # the producer may still be at work on what comes before; the coordinator tells if it has gone
                    ask(self.address, self.wait_s, what="waiting", split=partition.value)
        link.settimeout(None)
        buffer = BlockQueue(self.limit, spill=False)

        def receive() -> None:
            try:
                with link.makefile("rb") as stream:
                    while True:
                        head = stream.read(8)
                        size = struct.unpack("<q", head)[0] if len(head) == 8 else 0
                        block = stream.read(size) if size > 0 else b""
                        if len(head) < 8 or len(block) < size:
                            raise ConnectionError("the channel broke before its end")
                        if size < 0:
                            buffer.close()
                            return
                        buffer.put(block)
            except BaseException as e:  # noqa: BLE001  raised below, in the reader's thread
                buffer.fail(e)

        threading.Thread(target=receive, daemon=True).start()
        with link:
            while (block := buffer.get()) is not None:
                if not block:  # all before it has been taken
                    link.sendall(_READY)
                    continue
                if self.delay:
                    threading.Event().wait(self.delay)
                yield from pa.ipc.open_stream(block)


class ChannelSource(DataSource):
    """m partitions, each one consumer of a hand-off."""

    @classmethod
    def name(cls) -> str:
        return "featurebridge_channel"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema: StructType) -> DataSourceReader:
        return ChannelReader(schema, self.options)


def producer_task(address: tuple[str, int], spec: HandoffSpec, learner: str | None = None, args: Mapping[str, object] | None = None):  # noqa: ANN201
    """What each producer runs: register, connect, deal blocks in turn, and report on its channels."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        me, attempt, host = task.partitionId(), task.attemptNumber(), own_host(address)
        told = ask(address, 2 * spec.wait_s, what="producer", id=me, attempt=attempt, stage=task.stageId(), address=host, of=spec.n, learner=learner, args=dict(args or {}))
        links = [Channel(to, spec) for to in told["consumers"]]
        try:
            turn = 0
            for batch in batches:
                for at in range(0, batch.num_rows, spec.block_rows):
                    block = batch.slice(at, spec.block_rows)
                    links[turn % len(links)].put(_ipc(block), block.num_rows)
                    turn += 1
            for c in links:
                c.drain()
            for c in links:
                c.end()
        finally:
            for c in links:
                c.socket.close()
        ask(address, spec.wait_s, what="ended", id=me)
        numbers = [[getattr(c, x) for c in links] for x in ("rows", "blocks", "sent")] + [[c.buffer.spilled for c in links]]
        waited = [int(1000 * c.buffer.waited) for c in links]
        yield pa.record_batch(
            [pa.array([me] * len(links), pa.int32()), pa.array(told["splits"], pa.int32()), *(pa.array(x, pa.int64()) for x in (*numbers, waited)), pa.array([to[0] == host for to in told["consumers"]]), pa.array([attempt] * len(links), pa.int32())],
            names=["producer", "channel", "n_rows", "blocks", "sent_bytes", "spilled_bytes", "blocked_ms", "is_local", "attempt"],
        )

    return run


def free_slots(spark: SparkSession) -> int:
    """Task slots without a running task."""
    told = spark.sparkContext.statusTracker()
    busy = sum(info.numActiveTasks for s in told.getActiveStageIds() if (info := told.getStageInfo(s)))
    return spark.sparkContext.defaultParallelism - busy


def send(df: DataFrame, spec: HandoffSpec = HandoffSpec(), learner: str | None = None, args: Mapping[str, object] | None = None) -> Handoff:
    """Hand ``df`` over to consumers and, if ``learner`` names one, have the coordinator run it on their rows with ``args``.

    Producers are the tasks of the plan's last stage, n at most, and run at the same time as the consumers, so n + m slots must
    be free, which is checked first.  The rows are persisted in two copies, as they can't be made again; unpersist them when
    they are no longer needed.  The measured time of input ends when they are all there.
    """
    spark = df.sparkSession
    n, m, slots = spec.n, spec.consumers, free_slots(spark)
    if n + m > slots:
        raise ValueError(f"{n} producers and {m} consumers need {n + m} slots at once; {slots} are free: use the log or one plan")
    spark.dataSource.register(ChannelSource)
    received: dict = {}
    done = threading.Event()

    def consume(learner: str | None, args: Mapping[str, object]) -> None:
        try:
            host, port = coordinator.address
            told = {"host": host, "port": str(port), "m": str(m), "wait_s": str(spec.wait_s), "delay": str(spec.receive_delay_s), "recv_bytes": str(spec.recv_bytes), "schema": ", ".join(f"`{c}` {t}" for c, t in df.dtypes)}
            rows = spark.read.format(ChannelSource.name()).options(**told).load().persist(StorageLevel.MEMORY_AND_DISK_2)
            received["rows"] = rows
            rows.count()
            if learner is not None:
                from .. import learn

                received["learned"] = learn.run(learner, rows, **args)
        except BaseException as e:  # noqa: BLE001  raised below, in the caller's thread
            received["error"] = e
            coordinator.fail(str(e))
        finally:
            done.set()

    def tasks_of(stage: int) -> int | None:
        info = spark.sparkContext.statusTracker().getStageInfo(stage)
        return info.numTasks if info else None

    coordinator = Coordinator(n, m, consume, spec.wait_s, spark.conf.get("spark.driver.host"), tasks_of=tasks_of)
    try:
        try:
            stats = df.coalesce(n).mapInArrow(producer_task(coordinator.address, spec, learner, args), STATS).collect()
        except Exception as e:
            coordinator.fail(str(e))  # consumers that still wait end
            if coordinator.launched:
                done.wait()
            if "rows" in received:
                received["rows"].unpersist()
            raise e from received.get("error")
        if not coordinator.launched:  # a plan without partitions
            return Handoff(spark.createDataFrame([], df.schema), stats, None)
        coordinator.release()
        done.wait()  # each consumer ends with its channel
    finally:
        coordinator.close()
    if "error" in received:
        received["rows"].unpersist()
        raise received["error"]
    return Handoff(received["rows"], stats, received.get("learned"))


def local_fraction(stats: list) -> float:
    """The share of the rows that stayed on their machine."""
    total = sum(r.n_rows for r in stats)
    return sum(r.n_rows for r in stats if r.is_local) / total if total else 1.0


def recover(spark: SparkSession, make: DataFrame, spec: HandoffSpec, attempts: int = 3) -> Handoff:
    """Run the hand-off again if it fails, from the plan of ``make``: the restart of the whole unit."""
    for left in range(attempts - 1, -1, -1):
        try:
            return send(make, spec)
        except Exception:  # a failed stage arrives as the JVM's own error
            if not left:
                raise
    raise AssertionError
