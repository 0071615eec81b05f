"""A stage: the rotor's blocks visit all slots in turn while each slot keeps its anchor rows; mirrors are frozen.

The anchor is split over slots and a rotor block is in one slot at a time, so no two slots ever write the same row, and every
executor below gives the result of one serial order: (sweep, round, slot, wave, obs_id).

* ``serial``: one task replays that order; the reference for tests.
* ``rounds``: one job a round; a slot's cells meet the rows they need by a cogroup. Any task may be lost and run again.
* ``ring``: one gang-scheduled job a stage; each task sends its rotor block to the next over a socket and starts on what it
  receives, without a barrier between rounds. Spark's barrier, which a task leaves only at whole seconds, makes the tasks known to each other once;
  errors are summed up over the sockets.
* ``average``: every slot trains all rotor rows on its own cells; rows are averaged by counts at the end. Not serialisable, an ablation.

In ``ring`` and ``average`` the rows travel as broadcast arrays, checked against ``BROADCAST_BYTES``; beyond that a stage takes ``rounds``.
"""

from __future__ import annotations

import pickle
import socket
import struct
import tempfile
import threading
import time
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import BarrierTaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tensormill.operators.kernel import Block, Constraint, StoredBlock, row_kind, sweep_block

BROADCAST_BYTES = 256 << 20


@dataclass
class Stage:
    """What a stage needs besides rows: roles, layout and numeric settings."""

    rotor: int
    anchor: int
    mirrors: list[int]
    sizes: list[int]
    slots: int
    rank: int
    step: float
    reg: float
    constraint: Constraint | None = None
    sweeps: int = 1
    tol: float | None = None
    #: Updates for each (slot, rotor block) instead of whole sweeps, and where they begin.
    take: np.ndarray | None = None
    cursor: np.ndarray | None = None
    #: Seconds after which visits make no further updates; blocks still go round.
    seconds: float | None = None
    l1: float = 0.0
    #: For each mode, the part of a row's penalty that falls on one of its observations (None: all of it).
    shares: list[np.ndarray] | None = None


@dataclass
class Outcome:
    updates: int
    squares: float
    rotor: np.ndarray
    anchor: np.ndarray
    sent_bytes: int = 0
    sweeps: int = 1
    busy_seconds: float = 0.0
    #: observations of the last sweep, whose squared residuals are ``squares``
    met: int = 0
    #: squared residuals of all updates
    all_squares: float = 0.0


def block_range(size: int, slots: int, block: int) -> tuple[int, int]:
    """Rows of an even block: idx * slots // size == block."""
    return -(-block * size // slots), -(-(block + 1) * size // slots)


def blocks_of(frame: pd.DataFrame, stage: Stage) -> dict[int, Block]:
    """A slot's cells by rotor block, in the order of their waves."""
    out = {}
    for b, part in frame.groupby("rotor_block", sort=True):
        waves = part["wave"].to_numpy()
        order = np.lexsort((part["obs_id"].to_numpy(), waves))
        column = lambda c, kind: part[c].to_numpy(kind)[order]  # noqa: E731, B023
        out[int(b)] = Block(column(f"i{stage.rotor}", np.int64), column(f"i{stage.anchor}", np.int64), [column(f"i{m}", np.int64) for m in stage.mirrors], column("y", float), waves[order])
    return out


def stored_blocks(batches: Iterator[pa.RecordBatch], stage: Stage, folder: str) -> tuple[dict[int, dict[int, StoredBlock]], dict[int, np.ndarray]]:
    """The blocks of each slot in files, and the anchor rows that a slot's cells touch; batches come packed, or in the order of slot, block, wave and number."""
    blocks: dict[int, dict[int, StoredBlock]] = {}
    touched: dict[int, np.ndarray] = {}
    kind = row_kind(len(stage.mirrors))
    for batch in batches:
        if "data" in batch.schema.names:  # packed: parts in any order
            for s, r, start, data in zip(*(batch.column(c).to_pylist() for c in ("slot", "rotor_block", "start")), batch.column("data"), strict=True):
                own = blocks.setdefault(s, {})
                if r not in own:
                    own[r] = StoredBlock(f"{folder}/{s}-{r}", len(stage.mirrors))
                data = data.as_buffer()
                own[r].put(start, data)
                touched.setdefault(s, np.zeros(stage.sizes[stage.anchor], bool))[np.frombuffer(data, kind)["anchor"]] = True
            continue
        column = lambda c: batch.column(c).to_numpy()  # noqa: E731, B023
        slot, block = column("slot"), column("rotor_block")
        cut = [*np.flatnonzero(np.r_[True, (slot[1:] != slot[:-1]) | (block[1:] != block[:-1])]).tolist(), len(slot)] if len(slot) else [0]
        rows = [column(f"i{stage.rotor}"), column(f"i{stage.anchor}"), [column(f"i{m}") for m in stage.mirrors], column("y"), column("wave")]
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            s, r = int(slot[a]), int(block[a])
            own = blocks.setdefault(s, {})
            if r not in own:
                own[r] = StoredBlock(f"{folder}/{s}-{r}", len(stage.mirrors))
            own[r].append(rows[0][a:b], rows[1][a:b], [m[a:b] for m in rows[2]], rows[3][a:b], rows[4][a:b])
            touched.setdefault(s, np.zeros(stage.sizes[stage.anchor], bool))[rows[1][a:b]] = True
    return blocks, touched


def visit(blocks: dict[int, Block | StoredBlock], block: int, slot: int, rotor: np.ndarray, anchor: np.ndarray, mirrors: list[np.ndarray], stage: Stage, began: float = 0.0) -> tuple[int, float]:
    if block not in blocks or stage.seconds is not None and time.monotonic() - began > stage.seconds:
        return 0, 0.0
    take = None if stage.take is None else int(stage.take[slot, block])
    cursor = 0 if stage.cursor is None else int(stage.cursor[slot, block])
    shares = None if stage.shares is None else (stage.shares[stage.rotor], stage.shares[stage.anchor])
    return sweep_block(rotor, anchor, mirrors, blocks[block], stage.step, stage.reg, stage.constraint, cursor, take, stage.l1, shares)


def serial(cells: pd.DataFrame, factors: list[np.ndarray], stage: Stage) -> Outcome:
    rotor, anchor = factors[stage.rotor].copy(), factors[stage.anchor].copy()
    mirrors = [factors[m] for m in stage.mirrors]
    slots = {int(s): blocks_of(part, stage) for s, part in cells.groupby("slot")}
    updates, before, sweeps, all_squares, began = 0, None, 0, 0.0, time.monotonic()
    for _ in range(stage.sweeps):
        squares = n = 0
        for turn in range(stage.slots):
            for slot in range(stage.slots):
                k, e = visit(slots.get(slot, {}), (slot + turn) % stage.slots, slot, rotor, anchor, mirrors, stage, began)
                n, squares = n + k, squares + e
        updates, sweeps, all_squares = updates + n, sweeps + 1, all_squares + squares
        now = np.sqrt(squares / max(n, 1))
        if stage.tol is not None and before is not None and before - now < stage.tol or not np.isfinite(now):
            break
        before = now
    return Outcome(updates, squares, rotor, anchor, sweeps=sweeps, met=n, all_squares=all_squares)


def checked(factors: list[np.ndarray]) -> None:
    if sum(f.nbytes for f in factors) > BROADCAST_BYTES:
        raise ValueError("the factors exceed the bound of a broadcast: use fit_rounds")


def collected(rows: list) -> dict:
    return {(r.kind, r.block): pickle.loads(r.data) for r in rows}


OUT = "kind string, block int, data binary"
OUT_SCHEMA = pa.schema([("kind", pa.string()), ("block", pa.int32()), ("data", pa.binary())])


def reply(kind: str, block: int, value) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([kind]), pa.array([block], pa.int32()), pa.array([pickle.dumps(value)])], schema=OUT_SCHEMA)


def receive(link: socket.socket, size: int) -> bytes:
    parts = []
    while size:
        got = link.recv(min(size, 1 << 20))
        if not got:
            raise ConnectionError("a neighbour in the ring went away")
        parts.append(got)
        size -= len(got)
    return b"".join(parts)


def ring(spark: SparkSession, copy: DataFrame, factors: list[np.ndarray], stage: Stage, timeout: float = 600.0) -> Outcome:
    """All slots at once; needs a task slot for each partition of the copy. A lost task restarts the whole stage from the published factors."""
    checked(factors)
    shared = spark.sparkContext.broadcast(factors)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with tempfile.TemporaryDirectory() as folder:
            yield from turns(batches, folder)

    def turns(batches: Iterator[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
        context = BarrierTaskContext.get()
        me, slots = context.partitionId(), stage.slots
        blocks, touched = stored_blocks(batches, stage, folder)
        # hash partitioning may put several slots, or none, in a task; task p serves the slots whose cells it holds
        held = sorted(blocks)
        server = socket.create_server(("", 0))
        server.settimeout(timeout)
        host = socket.gethostbyname(socket.gethostname())
        said = context.allGather(pickle.dumps((host, server.getsockname()[1], held), 0).decode("latin-1"))
        peers = [pickle.loads(x.encode("latin-1")) for x in said]
        home = {s: p for p, (_, _, own) in enumerate(peers) for s in own}
        # slots without cells only pass blocks on; they live in the first task
        for s in range(slots):
            home.setdefault(s, 0)
        held = [s for s in range(slots) if home[s] == me]
        # task order: by its least slot, so that the ring has one link a task
        factors_here = shared.value
        anchor = factors_here[stage.anchor].copy()
        mirrors = [factors_here[m] for m in stage.mirrors]
        rotors = {s: factors_here[stage.rotor][slice(*block_range(stage.sizes[stage.rotor], slots, s))].copy() for s in held}
        inbox: dict[tuple, object] = {}
        ready = threading.Condition()

        def serve() -> None:
            while True:
                try:
                    link, _ = server.accept()
                except OSError:
                    return
                threading.Thread(target=listen, args=(link,), daemon=True).start()

        def listen(link: socket.socket) -> None:
            try:
                while True:
                    size = struct.unpack("!q", receive(link, 8))[0]
                    key, value = pickle.loads(receive(link, size))
                    with ready:
                        inbox[key] = value
                        ready.notify_all()
            except (ConnectionError, OSError):
                return

        threading.Thread(target=serve, daemon=True).start()
        links: dict[int, socket.socket] = {}
        sent = updates = 0
        busy = 0.0
        squares_of_sweep = 0.0

        def send(peer: int, key: tuple, value: object) -> None:
            nonlocal sent
            if peer == me:
                with ready:
                    inbox[key] = value
                return
            if peer not in links:
                links[peer] = socket.create_connection(peers[peer][:2], timeout)
            data = pickle.dumps((key, value))
            links[peer].sendall(struct.pack("!q", len(data)) + data)
            sent += len(data)

        def take(key: tuple) -> object:
            with ready:
                if not ready.wait_for(lambda: key in inbox, timeout):
                    raise TimeoutError("a neighbour in the ring sent nothing")
                return inbox.pop(key)

        def every_sum(sweep: int, own: list) -> list:
            """The sums of all tasks, in their order; the first task gathers and sends them. All tasks have ended the sweep when it returns."""
            send(0, ("sums", sweep, me), own)
            if me == 0:
                parts = [take(("sums", sweep, p)) for p in range(len(peers))]
                for p in range(len(peers)):
                    send(p, ("all", sweep), parts)
            return [x for part in take(("all", sweep)) for x in part]

        full = np.zeros_like(factors_here[stage.rotor])
        before, sweeps, squares, n, own_squares, started = None, 0, 0.0, 0, 0.0, time.monotonic()
        for sweep in range(stage.sweeps):
            sums = {s: (0, 0.0) for s in held}
            for turn in range(slots):
                for slot in held:
                    block = (slot + turn) % slots
                    if turn or sweep:
                        rotors[slot], carried = take((slot, sweep * slots + turn))
                    else:
                        carried = (0, 0.0)
                    low, high = block_range(stage.sizes[stage.rotor], slots, block)
                    full[low:high] = rotors[slot]
                    began = time.monotonic()
                    k, e = visit(blocks.get(slot, {}), block, slot, full, anchor, mirrors, stage, started)
                    busy += time.monotonic() - began
                    updates, own_squares = updates + k, own_squares + e
                    carried = (0, 0.0) if turn == 0 else carried
                    sums[slot] = (carried[0] + k, carried[1] + e)
                    last = turn == slots - 1 and sweep == stage.sweeps - 1
                    if not last and not (turn == slots - 1 and stage.tol is not None):
                        send(home[(slot - 1) % slots], ((slot - 1) % slots, sweep * slots + turn + 1), (full[low:high].copy(), sums[slot]))
                    else:
                        rotors[slot] = full[low:high].copy()
            sweeps += 1
            if stage.tol is not None or sweep == stage.sweeps - 1:
                # counts and squares went around with the blocks; one exchange a sweep decides for all
                every = every_sum(sweep, [sums[s] for s in held])
                squares_of_sweep, n = sum(x[1] for x in every), sum(x[0] for x in every)
                now = np.sqrt(squares_of_sweep / max(n, 1))
                stop = stage.tol is not None and before is not None and before - now < stage.tol or not np.isfinite(now)
                before = now
                if stop or sweep == stage.sweeps - 1:
                    squares = squares_of_sweep
                    break
                for slot in held:
                    send(home[(slot - 1) % slots], ((slot - 1) % slots, (sweep + 1) * slots), (rotors[slot], (0, 0.0)))
        # the last sums have come, so nobody waits for anything any more
        for link in links.values():
            link.close()
        server.close()
        for slot in held:
            yield reply("rotor", (slot + slots - 1) % slots, rotors[slot])
            idx = np.flatnonzero(touched[slot]) if slot in touched else np.zeros(0, np.int64)
            yield reply("anchor", slot, (idx, anchor[idx]))
        yield reply("trace", me, (updates, squares, sent, sweeps, busy, n, own_squares))

    try:
        rows = copy.mapInArrow(run, OUT, barrier=True).collect()  # rows of two factors: checked by the caller
    finally:
        shared.destroy()
    return assembled(rows, factors, stage)


def slot_rows(anchor: np.ndarray, stage: Stage, slot: int, frame: pd.DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Anchor rows that the slot's cells touch: only these can have changed."""
    idx = np.unique(frame.loc[frame["slot"] == slot, f"i{stage.anchor}"].to_numpy(np.int64)) if len(frame) else np.zeros(0, np.int64)
    return idx, anchor[idx]


def assembled(rows: list, factors: list[np.ndarray], stage: Stage) -> Outcome:
    found = collected(rows)
    rotor, anchor = factors[stage.rotor].copy(), factors[stage.anchor].copy()
    updates, squares, sent, sweeps, busy, met, total = 0, 0.0, 0, 1, 0.0, 0, 0.0
    for (kind, block), value in found.items():
        if kind == "rotor":
            rotor[slice(*block_range(stage.sizes[stage.rotor], stage.slots, block))] = value
        elif kind == "anchor":
            anchor[value[0]] = value[1]
        else:
            updates, squares, sent, sweeps, busy, met = updates + value[0], value[1], sent + value[2], value[3], busy + value[4], value[5]
            total += value[6]
    return Outcome(updates, squares, rotor, anchor, sent, sweeps, busy, met, total)


def rounds(spark: SparkSession, copy: DataFrame, factors: list[DataFrame], stage: Stage, keep) -> tuple[list[DataFrame], int, float, int]:
    """One sweep with factors as frames (idx, vec) of any size: a job a round, rows routed to the slots that need them.

    ``keep(frame)`` writes a frame to shared storage and reads it back. Returns the factors, updates, squares and rows shipped.
    """
    slots, rank = stage.slots, stage.rank
    block = lambda size: F.floor(F.col("idx").cast("long") * slots / size).cast("int")
    homes = keep(copy.select(F.col(f"i{stage.anchor}").alias("idx"), "slot").distinct())
    # a mirror's rows go to those slots only whose cells need them, once a stage
    needed = None
    for m in stage.mirrors:
        asked = copy.select("slot", F.col(f"i{m}").alias("idx")).distinct()
        rows = asked.join(factors[m], "idx").select("slot", F.lit(m).alias("mode"), "idx", "vec")
        needed = rows if needed is None else needed.union(rows)
    needed = keep(needed) if needed is not None else None
    rotor, anchor = factors[stage.rotor], factors[stage.anchor]
    updates, squares, shipped = 0, 0.0, 0
    schema = "mode int, idx int, vec array<double>, updates long, squares double"

    kinds = pa.schema([("mode", pa.int32()), ("idx", pa.int32()), ("vec", pa.list_(pa.float64())), ("updates", pa.int64()), ("squares", pa.float64())])

    def train(key, cells: pa.Table, rows: pa.Table) -> pa.Table:
        slot = key[0].as_py()
        mode, idx = rows.column("mode").to_numpy(), rows.column("idx").to_numpy()
        vec = rows.column("vec").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(-1, rank)
        numbers, dense = {}, {}
        for m in np.unique(mode).tolist():
            here = np.flatnonzero(mode == m)
            here = here[np.argsort(idx[here])]
            numbers[m], dense[m] = idx[here], vec[here].copy()
        n, e = 0, 0.0
        if cells.num_rows:
            frame = cells.to_pandas()
            for m in (stage.rotor, stage.anchor, *stage.mirrors):
                frame[f"i{m}"] = np.searchsorted(numbers[m], frame[f"i{m}"].to_numpy())
            own = blocks_of(frame, stage)
            for b in own:
                k, s = visit(own, b, slot, dense[stage.rotor], dense[stage.anchor], [dense[m] for m in stage.mirrors], stage)
                n, e = n + k, e + s
        out = [m for m in (stage.rotor, stage.anchor) if m in dense]
        sizes = [len(numbers[m]) for m in out]
        total = sum(sizes)
        values = np.concatenate([dense[m].ravel() for m in out]) if out else np.zeros(0)
        offsets = np.r_[np.arange(total + 1) * rank, total * rank]
        return pa.Table.from_arrays(
            [pa.array(np.r_[np.repeat(out, sizes), -1].astype(np.int32)), pa.array(np.concatenate([*(numbers[m] for m in out), [slot]]).astype(np.int32)), pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(values)), pa.array(np.r_[np.zeros(total, np.int64), n]), pa.array(np.r_[np.zeros(total), e])],
            schema=kinds,
        )

    for turn in range(slots):
        visiting = F.pmod(block(stage.sizes[stage.rotor]) - turn, F.lit(slots)).cast("int")
        rotor_rows = rotor.select(visiting.alias("slot"), F.lit(stage.rotor).alias("mode"), "idx", "vec")
        anchor_rows = anchor.join(homes, "idx").select("slot", F.lit(stage.anchor).alias("mode"), "idx", "vec")
        rows = rotor_rows.unionByName(anchor_rows)
        rows = rows.unionByName(needed) if needed is not None else rows
        cells = copy.filter(F.col("rotor_block") == F.pmod(F.col("slot") + turn, F.lit(slots)))
        done = keep(cells.groupBy("slot").cogroup(rows.groupBy("slot")).applyInArrow(train, schema))
        counted = done.filter("mode = -1").agg(F.sum("updates"), F.sum("squares")).first()
        updates, squares, shipped = updates + (counted[0] or 0), squares + (counted[1] or 0.0), shipped + 1
        rotor = done.filter(F.col("mode") == stage.rotor).select("idx", "vec")
        # rows without cells are in no slot and stay
        trained = done.filter(F.col("mode") == stage.anchor).select("idx", "vec")
        anchor = trained.union(anchor.join(trained.select("idx"), "idx", "left_anti"))
    out = list(factors)
    out[stage.rotor], out[stage.anchor] = rotor, keep(anchor)
    return out, updates, squares, shipped


def average(spark: SparkSession, copy: DataFrame, factors: list[np.ndarray], stage: Stage) -> Outcome:
    checked(factors)
    shared = spark.sparkContext.broadcast(factors)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        frames = [b.to_pandas() for b in batches]
        if not frames:
            return
        frame = pd.concat(frames)
        rotor, anchor = shared.value[stage.rotor].copy(), shared.value[stage.anchor].copy()
        mirrors = [shared.value[m] for m in stage.mirrors]
        for slot, part in frame.groupby("slot"):
            blocks, n, e = blocks_of(part, stage), 0, 0.0
            for turn in range(stage.slots):
                k, s = visit(blocks, (int(slot) + turn) % stage.slots, int(slot), rotor, anchor, mirrors, stage)
                n, e = n + k, e + s
            weight = np.bincount(part[f"i{stage.rotor}"], minlength=len(rotor))
            yield reply("average", int(slot), (weight, rotor * weight[:, None], slot_rows(anchor, stage, int(slot), frame), n, e))

    found = collected(copy.mapInArrow(run, OUT).collect())
    rotor, anchor = factors[stage.rotor].copy(), factors[stage.anchor].copy()
    weight, total = np.zeros(len(rotor)), np.zeros_like(rotor)
    updates, squares = 0, 0.0
    for w, rows, (idx, own), n, e in found.values():
        weight, total, updates, squares = weight + w, total + rows, updates + n, squares + e
        anchor[idx] = own
    rotor[weight > 0] = total[weight > 0] / weight[weight > 0, None]
    return Outcome(updates, squares, rotor, anchor, met=updates, all_squares=squares)
