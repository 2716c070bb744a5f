"""Rounds to the fixpoint: solve once, then repair only where mail arrived.

Each fragment lies in a file of the shared folder that workers map; its state
after a round is a file beside, named by fragment and round.  A round moves mail
only: values are merged by slot, addressed to the slot's holders, and sorted
by fragment (two exchanges).  A state file appears by a rename when it is
complete, so a repeated task writes the same once more, and a fragment's state
is its file of the highest round.  Every round's reports are one written table,
so lineage stays short and a lost executor costs at most the round at hand.
"""

from __future__ import annotations

import json
import pickle
import time
import uuid
from collections.abc import Iterator
from contextlib import suppress
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.fs
from pyspark.sql import DataFrame, Observation, functions as F

from ..fragments import file_of, opened, stored
from ..model import FragmentedGraph
from ..storage import appearing, discard, file_system, new_path, remove, stash
from .mailbox import route
from .program import FragmentProgram

#: Bytes of a mail row besides its value: fragment, query, node.
ROW_BYTES = 16
#: Reports of a fragment in one row of a round's table.
REPORTS = 1 << 16


def _result(value_type: str) -> str:
    return f"fid int, mail_rows long, mail_bytes long, changed long, touched long, again boolean, seconds double, out array<struct<q:int,node:bigint,value:{value_type}>>"


_VALUE = {"long": pa.int64(), "bigint": pa.int64(), "double": pa.float64(), "struct<t:bigint,o:bigint,f:array<double>>": pa.struct([("t", pa.int64()), ("o", pa.int64()), ("f", pa.list_(pa.float64()))])}


def write_state(folder: str, fid: int, k: int, data: bytes) -> None:
    with appearing(f"{folder}/{fid}/{k}") as out:
        out.write(data)


def read_state(folder: str, fid: int, before: int) -> bytes:
    """The state of the last round below ``before``."""
    fs, path = file_system(f"{folder}/{fid}")
    names = [x.base_name for x in fs.get_file_info(pa.fs.FileSelector(path))]
    k = max(int(x) for x in names if not x.startswith("draft") and int(x) < before)
    with fs.open_input_file(f"{path}/{k}") as f:
        return f.read()


def forget_states(folder: str, fid: int) -> None:
    """Delete the states but for the last two: the older one is for a task of the last round that runs again."""
    fs, path = file_system(f"{folder}/{fid}")
    names = [x.base_name for x in fs.get_file_info(pa.fs.FileSelector(path))]
    for k in sorted(int(x) for x in names if not x.startswith("draft"))[:-2]:
        with suppress(FileNotFoundError):  # another attempt was first
            fs.delete_file(f"{path}/{k}")


def _boxes(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """The mail of each fragment, from rows that are sorted by fragment; a row without a node is no mail."""
    held, last = [], None

    def box() -> tuple[int, pa.Table]:
        mail = pa.Table.from_batches(held)
        return last, (mail.filter(mail["node"].is_valid()) if mail["node"].null_count else mail).combine_chunks()

    for b in batches:
        fid = b.column("fid").to_numpy()
        cuts = np.flatnonzero(np.diff(fid)) + 1
        for lo, hi in zip([0, *cuts], [*cuts, len(b)], strict=True):
            if lo == hi:
                continue
            if held and fid[lo] != last:
                yield box()
                held = []
            last = int(fid[lo])
            held.append(b.slice(lo, hi - lo))
    if held:
        yield box()


def _column(mail: pa.Table, name: str) -> pa.Array:
    chunks = mail[name].chunks
    return chunks[0] if chunks else pa.array([], mail[name].type)


def _step(program: FragmentProgram, query, mode: str, k: int, folder: str, everything: bool, files: str):
    kind = _VALUE[program.value_type]
    entry = pa.struct([("q", pa.int32()), ("node", pa.int64()), ("value", kind)])

    def solved(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for fid in b.column("fid").to_pylist():
                began, frag = time.perf_counter(), opened(file_of(files, fid))
                yield fid, frag, began, 0, 0, program.solve(query, frag)

    def repaired(batches: Iterator[pa.RecordBatch]):
        for fid, mail in _boxes(batches):
            began, frag = time.perf_counter(), opened(file_of(files, fid))
            q, node, value = (_column(mail, c) for c in ("q", "node", "value"))
            n = len(q)
            size = ROW_BYTES * n + (8 * n if pa.types.is_primitive(kind) else value.nbytes)
            if pa.types.is_primitive(kind):
                value = value.to_numpy(zero_copy_only=False)
            state = pickle.loads(read_state(folder, fid, k))
            go_on = program.absorb if mode == "absorb" else program.resolve
            yield fid, frag, began, n, size, go_on(query, frag, state, q.to_numpy(zero_copy_only=False), node.to_numpy(zero_copy_only=False), value)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for fid, frag, began, rows, size, r in solved(batches) if mode == "solve" else repaired(batches):
            write_state(folder, fid, k, r.dump())
            forget_states(folder, fid)
            changed, out = len(r.node), (r.q, r.node, r.value)
            if everything:
                out = program.slots(query, frag, r.state)
            out = pa.StructArray.from_arrays([x.cast(t.type) if isinstance(x, pa.Array) else pa.array(x, t.type) for x, t in zip(out, entry, strict=True)], fields=list(entry))
            seconds = time.perf_counter() - began
            # Reports come in rows of bounded size; the first has the counts.
            for lo in range(0, max(1, len(out)), REPORTS):
                part = out.slice(lo, REPORTS)
                lists = pa.ListArray.from_arrays(pa.array([0, len(part)], pa.int32()), part)
                counts = [pa.array([x if lo == 0 else None], pa.int64()) for x in (rows, size, changed, r.touched)]
                again, took = pa.array([r.again if lo == 0 else None], pa.bool_()), pa.array([seconds if lo == 0 else None], pa.float64())
                yield pa.record_batch([pa.array([fid], pa.int32()), *counts, again, took, lists], names=["fid", "mail_rows", "mail_bytes", "changed", "touched", "again", "seconds", "out"])

    return run


def _gather(program: FragmentProgram, query, folder: str, rounds: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for fid, file in zip(b.column("fid").to_pylist(), b.column("file").to_pylist(), strict=True):
                yield pa.record_batch(program.gather(query, opened(file), pickle.loads(read_state(folder, fid, rounds))).columns)

    return run


def _states(folder: str, rounds: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for fid in b.column("fid").to_pylist():
                yield pa.record_batch([pa.array([fid], pa.int32()), pa.array([read_state(folder, fid, rounds)], pa.binary())], names=["fid", "state"])

    return run


def _begin(folder: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for fid, state in zip(b.column("fid").to_pylist(), b.column("state"), strict=True):
                write_state(folder, fid, -1, state.as_py())
            yield pa.record_batch([b.column("fid")], names=["fid"])

    return run


@dataclass
class RunResult:
    df: DataFrame
    rounds: int
    metrics: list[dict]
    logs: list[DataFrame] = field(default_factory=list)
    state: DataFrame | None = None
    converged: bool = True
    folder: str | None = None

    def forget(self) -> None:
        """Delete the reports and states of a run whose answer nobody reads any more."""
        discard(*self.logs)
        if self.folder:
            remove(self.df.sparkSession, self.folder)

    def history(self) -> DataFrame:
        """``round, q, node, value``: every slot value that was reported, by round."""
        if len(self.logs) < self.rounds:
            raise ValueError("this run kept the reports of its last round only")
        out = None
        for k, log in enumerate(self.logs):
            rows = log.select(F.lit(k).alias("round"), F.explode("out").alias("x")).select("round", "x.q", "x.node", "x.value")
            out = rows if out is None else out.union(rows)
        return out


def dealt(rows: DataFrame, shards: int) -> DataFrame:
    """Rows dealt by fragment number, so that no task has two fragments while another has none."""
    return rows.repartitionById(shards, F.pmod("fid", F.lit(shards)).cast("int"))


def homes(fg: FragmentedGraph) -> tuple[DataFrame, DataFrame]:
    """``fid, file`` dealt by fragment, and the holders of border nodes dealt by node; both are kept."""
    kept = getattr(fg, "_homes", None)
    if kept is None:
        kept = fg._homes = dealt(stored(fg), fg.shards).persist(), fg.holders.select("node", "fid").repartition(fg.shards, "node").persist()
    return kept


def run(
    fg: FragmentedGraph,
    program: FragmentProgram,
    query,
    max_rounds: int = 10_000,
    incremental: bool = True,
    changed_only: bool = True,
    start: tuple[DataFrame, DataFrame] | None = None,
    history: bool = True,
) -> RunResult:
    """Run a program to its fixpoint, or for ``max_rounds`` (then ``converged`` is false).

    ``start`` = (state, mail) continues from an earlier state instead of solving.
    Without ``changed_only`` fragments ship all their border slots in each round.
    Without ``history`` a round's reports are deleted when the next round is written.
    """
    home, holders = homes(fg)
    folder = new_path(fg.packed.sparkSession, "run")
    ddl = _result(program.value_type)
    metrics, logs = [], []
    total = ("mail_rows", "mail_bytes", "changed", "touched")

    def materialised(rows: DataFrame, mode: str, k: int, began: float) -> tuple[DataFrame, int]:
        """Write a round; its counts come with the same job."""
        df = rows.mapInArrow(_step(program, query, mode, k, folder, not changed_only, fg._folder), ddl)
        seen = Observation(f"round-{uuid.uuid4().hex}")
        counts = [F.count("seconds").alias("active"), F.sum(F.size("out")).alias("out_rows"), *[F.sum(c).alias(c) for c in total], F.count_if("again").alias("again"), F.max("seconds").alias("slowest"), F.avg("seconds").alias("mean")]
        log = stash(df.observe(seen, *counts), "round")
        row = {name: value or 0 for name, value in seen.get.items()}
        metrics.append({"round": k, **row, "millis": int(1000 * (time.time() - began))})
        return log, row["changed"] + row["again"]

    k, began = 0, time.time()
    if start is None:
        log, sent = materialised(home, "solve", 0, began)
        logs.append(log)
        mail = None
    else:
        stash(start[0].mapInArrow(_begin(folder), "fid int"), "begun")
        mail, sent, k = start[1], 1, -1
    mode = "absorb" if incremental else "resolve"
    while sent and k + 1 < max_rounds:
        k, began = k + 1, time.time()
        if mail is None:
            out = log.select("fid", F.explode("out").alias("x")).select("fid", "x.q", "x.node", "x.value")
            mail = route(out, holders, program.merge, changed_only, fg.shards)
        if metrics and metrics[-1]["again"]:
            mail = mail.unionByName(log.where("again").select("fid"), allowMissingColumns=True)
        # A null is no mail: the fragment only goes on.
        boxes = dealt(mail.select("fid", "q", "node", "value"), fg.shards).sortWithinPartitions("fid")
        log, sent = materialised(boxes, mode, k, began)
        if not history:
            discard(*logs)
            logs.clear()
        logs.append(log)
        mail = None
    df = home.mapInArrow(_gather(program, query, folder, k + 1), program.answer_ddl)
    state = home.mapInArrow(_states(folder, k + 1), "fid int, state binary")
    return RunResult(df, len(metrics), metrics, logs, state, not sent, folder)


def save_manifest(result: RunResult, path: str) -> None:
    """The state and the round number, to go on from after a stop."""
    spark = result.df.sparkSession
    result.state.write.mode("overwrite").parquet(f"{path}/state")
    pending = result.logs[-1].select("fid", F.explode("out").alias("x")).select("fid", "x.q", "x.node", "x.value")
    pending.write.mode("overwrite").parquet(f"{path}/out")
    spark.createDataFrame([(json.dumps({"rounds": result.rounds}),)], "value string").write.mode("overwrite").text(f"{path}/manifest")


def resume(fg: FragmentedGraph, program: FragmentProgram, query, path: str, **options) -> RunResult:
    """Go on from a saved manifest."""
    spark = fg.packed.sparkSession
    state, out = spark.read.parquet(f"{path}/state"), spark.read.parquet(f"{path}/out")
    return run(fg, program, query, start=(state, route(out, fg.holders, program.merge)), **options)


