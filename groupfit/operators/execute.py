"""Model selection per group: the hybrid execution and every baseline, over one frame (row_key, group_id, x, y, is_valid).

A fit settles the rows once as blocks on their workers, then runs jobs. In a job each task trains some of its worker's whole
groups from start to end, and gives the shards of cut groups what they need for the present epoch: partial artifacts leave
each shard once, meet in a shuffle by (group, configuration), and the next models go out to the shards with the next
job. Models and artifacts stay in tables of the shared folder; the driver sees three numbers a job.
"""

from __future__ import annotations

import pickle
import resource
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from groupfit.functions.storage import compiled, scratch, write_table
from groupfit.operators import blocks as B
from groupfit.operators import place as P
from groupfit.operators.boost import CHUNK, columns_of
from groupfit.operators.grouping import group_stats, large_groups

RESULT = "group_id long, config_id int, n_train long, loss double, n_valid long, n_right long, theta array<double>"
#: All that tasks write. ``kind``: unit (a model in training), partial (an artifact of a shard), score (after an epoch), final,
#: visit (who trained what when) and task (what a task used). Units and partials number configurations by place.
NOTE = "kind string, group_id long, config_id int, shard_id int, n_shards int, worker_id int, epoch int, active boolean, start long, stop long, n long, loss double, n_valid long, n_right long, theta array<double>, body binary, state binary"
NOTE_SCHEMA = B.schema_of(NOTE)
#: Bytes of models up to which they are broadcast to the shards; beyond, shards and models meet in a sort-merge join.
BROADCAST_BYTES = 64 << 20
#: Units that one task steps, and passes between two looks at how many units are still in training.
STEP_UNITS, LOOKS = 64, 4
#: Numbers of all models that data parallelism, whose driver steps them, may hold.
DRIVER_NUMBERS = 200_000_000
MODES = ("hybrid", "gtp", "mtp", "dp", "sp", "mop", "serial")


@dataclass(frozen=True)
class Stop:
    """A unit stops after its epochs, or once its training loss moved by less than ``tol`` (relative, over 1) ``patience`` times."""

    tol: float = 0.0
    patience: int = 1


@dataclass
class Work:
    """What a task does with a shard, whatever the learner: ``configs`` are numbered by place."""

    learner: object
    configs: list[dict]
    epochs: int
    stop: Stop = Stop()

    @property
    def sampling(self) -> bool:
        return self.learner.pattern == "sampling"

    @property
    def exact(self) -> bool:
        """Whether the order of a shard's rows matters: to mini-batches, and to draws from the rows."""
        return self.learner.pattern == "sequential" or getattr(self.learner, "sample", 1.0) < 1

    def epochs_of(self, c: int) -> int:
        return int(self.configs[c].get("epochs", self.epochs))

    def new(self, width: int, c: int) -> dict:
        unit = {"epoch": 0, "loss": None, "calm": 0, "active": self.epochs_of(c) > 0}
        if self.sampling:
            return unit | {"trees": [], "growing": self.learner.begin()}
        theta, states = self.learner.init(width, [self.configs[c]])
        return unit | {"theta": theta[0], "state": states[0]}

    def pack(self, unit: dict) -> tuple[bytes, bytes]:
        """(what shards need, the rest). Mini-batch models travel whole."""
        travels = {k: v for k, v in unit.items() if k in ("theta", "trees", "growing", "epoch")}
        if self.learner.pattern == "sequential":
            return pickle.dumps(unit), b""
        return pickle.dumps(travels), pickle.dumps({k: v for k, v in unit.items() if k not in travels})

    @staticmethod
    def unpack(body: bytes, state: bytes = b"") -> dict:
        return pickle.loads(body) | (pickle.loads(state) if state else {})

    def collect(self, units: dict[int, dict], x: np.ndarray, y: np.ndarray, keys: list[tuple[int, tuple[int, ...]]], memo: dict | None = None) -> dict[int, tuple[np.ndarray, float]]:
        """By configuration: the artifact of some training rows, and their loss; of a tree's passes the first tells the loss, which
        is the same in all. ``keys`` say for how many rows each, in turn, draws are made. ``memo`` keeps margins of resident rows."""
        if not self.sampling:
            found, loss = self.learner.partial(np.stack([u["theta"] for u in units.values()]), x, y)
            return {c: (found[k], float(loss[k])) for k, c in enumerate(units)}
        out, columns = {}, columns_of(x)
        for c, u in units.items():
            done, margin = (memo or {}).get(c, (0, np.zeros(len(y))))
            margin = margin + self.learner.margins(u["trees"][done:], x, columns)
            if memo is not None:
                memo[c] = (len(u["trees"]), margin)
            loss = float((np.logaddexp(0.0, margin) - y * margin).sum()) if u["growing"].asked == [0] else 0.0
            on = np.concatenate([self.learner.drawn(n, *key, u["epoch"]) for n, key in keys])
            out[c] = self.learner.statistics(u["growing"], margin, x, y, on, columns), loss
        return out

    def advance(self, unit: dict, c: int, artifact: np.ndarray, n: int, loss: float) -> dict:
        """The unit after what all its shards sent; an epoch of boosting takes several passes."""
        config = self.configs[c]
        if self.sampling:
            if unit["growing"].asked == [0]:
                unit = unit | {"begun": loss}
            loss = unit["begun"]
            tree = self.learner.grow(unit["growing"], artifact, int(config["leaves"]), config["rate"])
            if tree is None:
                return unit
            unit = unit | {"trees": [*unit["trees"], tree], "growing": self.learner.begin()}
        else:
            theta, state = self.learner.step(unit["theta"], unit["state"], artifact, n, config)
            unit = unit | {"theta": theta, "state": state}
        return self.passed(unit, c, loss / max(n, 1))

    def passed(self, unit: dict, c: int, loss: float) -> dict:
        """The unit after an epoch that began (or, of mini-batches, went) with this mean loss."""
        calm = 0
        if self.stop.tol > 0 and unit["loss"] is not None and abs(unit["loss"] - loss) <= self.stop.tol * max(1.0, abs(loss)):
            calm = unit["calm"] + 1
        epoch = unit["epoch"] + 1
        if self.learner.pattern == "sequential":
            unit = unit | {"state": unit["state"] | {"loss": 0.0}}
        return unit | {"epoch": epoch, "loss": loss, "calm": calm, "active": epoch < self.epochs_of(c) and (self.stop.tol <= 0 or calm < self.stop.patience)}

    def visit(self, units: dict[int, dict], rows: Iterator[tuple[np.ndarray, np.ndarray]]) -> dict[int, dict]:
        """Mini-batch models after a pass over rows that come in pieces; the mean loss of what they saw adds up in the unit."""
        order = list(units)
        theta, states = self.learner.visit_stream(np.stack([units[c]["theta"] for c in order]), [units[c]["state"] for c in order], rows, [self.configs[c] for c in order])
        return {c: units[c] | {"theta": theta[k], "state": states[k]} for k, c in enumerate(order)}

    def evaluate(self, units: dict[int, dict], x: np.ndarray, y: np.ndarray, memo: dict | None = None) -> dict[int, tuple[float, int, int]]:
        """By configuration: sum of losses, right labels, labels."""
        if not len(y):
            return dict.fromkeys(units, (0.0, 0, 0))
        if self.sampling:
            out, columns = {}, columns_of(x)
            for c, u in units.items():
                done, z = (memo or {}).get(c, (0, np.zeros(len(y))))
                z = z + self.learner.margins(u["trees"][done:], x, columns)
                if memo is not None:
                    memo[c] = (len(u["trees"]), z)
                out[c] = float((np.logaddexp(0.0, z) - y * z).sum()), int(((z > 0) == (y > 0.5)).sum()), len(y)
            return out
        loss, right, n = self.learner.evaluate(np.stack([u["theta"] for u in units.values()]), x, y)
        return {c: (float(loss[k]), int(right[k]), n) for k, c in enumerate(units)}

    def model(self, unit: dict) -> tuple[list[float], bytes]:
        """(parameters, or the leaf values of all trees; the serialised model)."""
        if self.sampling:
            return [v for t in unit["trees"] for v in t.leaf_values()], pickle.dumps(unit["trees"])
        return [float(v) for v in unit["theta"]], pickle.dumps(unit["theta"])


def now() -> int:
    return time.time_ns() // 1000


def note(kind: str, head: B.Head, c: int, epoch: int = 0, active: bool = False, start: int = 0, stop: int = 0, n: int = 0, loss: float = 0.0, n_valid: int = 0, n_right: int = 0, theta=None, body=None, state=None) -> tuple:
    return kind, head.group_id, c, head.shard_id, head.n_shards, head.worker_id, epoch, active, start, stop, n, loss, n_valid, n_right, theta, body, state


class Task:
    """The work of one partition in one job, as rows of NOTE."""

    def __init__(self, work: Work, curves: bool = False, fused: bool = True, copies: int = 0, last: bool = False):
        self.work, self.curves, self.fused, self.copies, self.last = work, curves, fused, copies, last

    def __call__(self, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        began, used = now(), time.process_time_ns()
        worker = -1
        for head, rows in B.shards(batches, self.work.sampling):
            worker = head.worker_id
            if not head.cut:
                made = list(self.whole(head, rows))
            elif not head.mail:
                continue
            elif self.last:
                made = list(self.final(head, rows))
            else:
                made = list(self.passing(head, rows) if self.work.learner.pattern == "sequential" else self.partials(head, rows))
            yield B.table(made, NOTE_SCHEMA)
        if worker >= 0:
            nobody = B.Head(-1, -1, 0, worker, False, 0, {})
            yield B.table([note("task", nobody, -1, start=began, stop=now(), n=(time.process_time_ns() - used) // 1000, n_valid=resource.getrusage(resource.RUSAGE_SELF).ru_maxrss)], NOTE_SCHEMA)

    def bundles(self, chosen: list[int]) -> list[list[int]]:
        """Configurations that share a pass, or one after the other."""
        return [chosen] if self.fused else [[c] for c in chosen]

    def visits(self, head: B.Head, chosen: list[int], start: int, epoch: int) -> Iterator[tuple]:
        """Who trained what: fused configurations are one visit, which is numbered by the first."""
        yield note("visit", head, self.work.configs[chosen[0]]["config_id"], epoch, start=start, stop=now(), n=len(chosen))

    def told(self, kind: str, head: B.Head, c: int, epoch: int, train: tuple, valid: tuple, **more) -> tuple:
        return note(kind, head, self.work.configs[c]["config_id"], epoch, n=more.pop("rows"), loss=train[0], n_valid=valid[2], n_right=valid[1], **more)

    def whole(self, head: B.Head, rows: Iterator[B.Rows]) -> Iterator[tuple]:
        """All configurations and epochs of one group where it lies: no exchange."""
        work = self.work
        x, y, valid = B.hold(rows)
        resident = not isinstance(x, np.memmap)
        step = max(1, len(y)) if resident else max(1, B.BLOCK_BYTES // (8 * x.shape[1]))
        slices = [slice(at, at + step) for at in range(0, max(1, len(y)), step)]
        part = lambda s, v: (x[s][valid[s] == v], y[s][valid[s] == v])
        kept = {v: [part(s, v) for s in slices] for v in (False, True)} if resident else None
        pieces = lambda v: iter(kept[v]) if kept else (part(s, v) for s in slices)
        n = int((~valid).sum())
        chosen = list(range(len(work.configs)))
        for bundle in self.bundles(chosen[head.worker_id :: self.copies] if self.copies else chosen):
            start = now()
            units = {c: work.new(x.shape[1], c) for c in bundle}
            memos = {v: [{} for _ in slices] if work.sampling and resident else [None] * len(slices) for v in (False, True)}

            def tell(kind: str, chosen: list[int], units=units, memos=memos, **more) -> Iterator[tuple]:
                sums = {v: dict.fromkeys(chosen, (0.0, 0, 0)) for v in (False, True)}
                for v in (False, True):
                    for k, (px, py) in enumerate(pieces(v)):
                        for c, found in work.evaluate({c: units[c] for c in chosen}, px, py, memos[v][k]).items():
                            sums[v][c] = tuple(a + b for a, b in zip(sums[v][c], found, strict=True))
                for c in chosen:
                    theta, body = work.model(units[c]) if kind == "final" else (None, None)
                    yield self.told(kind, head, c, units[c]["epoch"], sums[False][c], sums[True][c], rows=n, theta=theta, body=body)

            while going := [c for c in bundle if units[c]["active"]]:
                before = {c: units[c]["epoch"] for c in going}
                if work.learner.pattern == "sequential":
                    for c, unit in work.visit({c: units[c] for c in going}, pieces(False)).items():
                        units[c] = work.passed(unit, c, unit["state"]["loss"] / max(n, 1))
                else:
                    sums: dict[int, tuple] = {}
                    for k, (px, py) in enumerate(pieces(False)):
                        for c, found in work.collect({c: units[c] for c in going}, px, py, [(len(py), (head.group_id, 0, k))], memos[False][k]).items():
                            sums[c] = found if c not in sums else (sums[c][0] + found[0], sums[c][1] + found[1])
                    for c in going:
                        units[c] = work.advance(units[c], c, sums[c][0], n, sums[c][1])
                if self.curves:
                    yield from tell("score", [c for c in going if units[c]["epoch"] > before[c]])
            yield from tell("final", bundle)
            yield from self.visits(head, bundle, start, 0)

    def partials(self, head: B.Head, rows: Iterator[B.Rows]) -> Iterator[tuple]:
        """One artifact per configuration from a shard of a cut group, summed over its blocks as they come."""
        work, start = self.work, now()
        units = {c: work.unpack(body) for c, body in sorted(head.mail.items())}
        sums: dict[int, tuple] = {}
        seen = dict.fromkeys(units, (0.0, 0, 0))
        n = 0
        for keys, x, y, valid in self.joined(head, rows):
            n += int((~valid).sum())
            for c, found in work.collect(units, x[~valid], y[~valid], keys).items():
                sums[c] = found if c not in sums else (sums[c][0] + found[0], sums[c][1] + found[1])
            if self.curves:
                for c, found in work.evaluate(units, x[valid], y[valid]).items():
                    seen[c] = tuple(a + b for a, b in zip(seen[c], found, strict=True))
        for c, unit in units.items():
            yield note("partial", head, c, unit["epoch"], n=n, loss=sums[c][1], body=pickle.dumps(sums[c][0]))
            if self.curves and unit["epoch"] and not (work.sampling and unit["growing"].asked != [0]):
                yield self.told("score", head, c, unit["epoch"], (sums[c][1],), seen[c], rows=n)
        yield from self.visits(head, list(units), start, min(u["epoch"] for u in units.values()))

    def joined(self, head: B.Head, rows: Iterator[B.Rows]) -> Iterator[tuple]:
        """Blocks with their keys and training rows (see Work.collect); of narrow ones some are put together, as each call on them
        has costs of its own."""
        held: list[tuple] = []
        for k, block in enumerate(rows):
            held.append(((int((~block[2]).sum()), (head.group_id, head.shard_id, k)), *block))
            if not self.work.sampling or sum(len(h[2]) for h in held) >= CHUNK:
                yield [h[0] for h in held], *(np.concatenate([h[j] for h in held]) if len(held) > 1 else held[0][j] for j in (1, 2, 3))
                held = []
        if held:
            yield [h[0] for h in held], *(np.concatenate([h[j] for h in held]) for j in (1, 2, 3))

    def passing(self, head: B.Head, rows: Iterator[B.Rows]) -> Iterator[tuple]:
        """Models that are at this shard make their pass over it and go on."""
        work = self.work
        units = {c: work.unpack(body) for c, body in sorted(head.mail.items())}
        kept = None if self.fused else [(x[~v], y[~v]) for x, y, v in rows]
        n = 0

        def train() -> Iterator[tuple[np.ndarray, np.ndarray]]:
            nonlocal n
            for x, y, v in rows:
                n += int((~v).sum())
                yield x[~v], y[~v]

        for bundle in self.bundles(list(units)):
            start = now()
            after = work.visit({c: units[c] for c in bundle}, train() if kept is None else iter(kept))
            if kept is not None:
                n = sum(len(y) for _, y in kept)
            for c, unit in after.items():
                unit["shards"], unit["rows"] = unit.get("shards", 0) + 1, unit.get("rows", 0) + n
                if unit["shards"] == head.n_shards:
                    unit = work.passed(unit, c, unit["state"]["loss"] / max(unit["rows"], 1)) | {"shards": 0, "rows": 0}
                body, _ = work.pack(unit)
                yield note("unit", head, c, unit["epoch"], unit["active"], body=body)
            yield from self.visits(head, bundle, start, min(u["epoch"] for u in after.values()))

    def final(self, head: B.Head, rows: Iterator[B.Rows]) -> Iterator[tuple]:
        """Scores of finished models on a shard; the first shard has the models as well."""
        work = self.work
        units = {c: work.unpack(body) for c, body in sorted(head.mail.items())}
        sums = {v: dict.fromkeys(units, (0.0, 0, 0)) for v in (False, True)}
        n = 0
        for x, y, valid in rows:
            n += int((~valid).sum())
            for v in (False, True):
                for c, found in work.evaluate(units, x[valid == v], y[valid == v]).items():
                    sums[v][c] = tuple(a + b for a, b in zip(sums[v][c], found, strict=True))
        for c, unit in units.items():
            theta, body = work.model(unit) if head.shard_id == 0 else (None, None)
            kinds = ("final", "score") if self.curves else ("final",)
            for kind in kinds:
                yield self.told(kind, head, c, unit["epoch"], sums[False][c], sums[True][c], rows=n, theta=theta if kind == "final" else None, body=body if kind == "final" else None)


def stepping(work: Work) -> Callable:
    """Units after the artifacts of their shards, from rows in order of (group, configuration, kind, shard); other rows pass."""
    names = [f.name for f in NOTE_SCHEMA]

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            yield from batch.to_pylist()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made = []
        for (group, c), part in groupby(rows(batches), key=lambda r: (r["group_id"], r["config_id"])):
            artifact, n, loss = None, 0, 0.0
            for r in part:
                if r["kind"] == "partial":
                    found = pickle.loads(r["body"])
                    artifact, n, loss = found if artifact is None else artifact + found, n + r["n"], loss + r["loss"]
                elif r["kind"] == "unit" and artifact is not None:
                    unit = work.advance(work.unpack(r["body"], r["state"]), c, artifact, n, loss)
                    body, state = work.pack(unit)
                    made.append(note("unit", B.Head(group, 0, r["n_shards"], -1, True, 0, {}), c, unit["epoch"], unit["active"], body=body, state=state))
                else:
                    made.append(tuple(r[k] for k in names))
            if len(made) >= 256:
                yield B.table(made, NOTE_SCHEMA)
                made = []
        yield B.table(made, NOTE_SCHEMA)

    return run


def starting(work: Work) -> Callable:
    """The first units of cut groups, from the first block of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for head, _ in B.shards(batches, work.sampling):
            made = []
            for c in range(len(work.configs)):
                unit = work.new(head.width, c)
                body, state = work.pack(unit)
                made.append(note("unit", head, c, 0, unit["active"], body=body, state=state))
            yield B.table(made, NOTE_SCHEMA)

    return run


@dataclass
class Fitted:
    """What a fit leaves, as tables: ``scores`` (RESULT), ``models`` (group_id, config_id, epochs, theta, model), ``curves``, ``log`` of
    visits (as schedule.SCHEDULE, in microseconds), ``tasks``, and seconds by phase."""

    scores: DataFrame
    models: DataFrame
    curves: DataFrame
    log: DataFrame
    tasks: DataFrame
    placement: DataFrame
    stats: DataFrame
    phases: dict[str, float] = field(default_factory=dict)
    jobs: int = 0

    @property
    def best(self) -> DataFrame:
        return best_per_group(self.scores)


class Run:
    """One fit. ``isolation`` of mini-batch models is 'config' (a model is at one shard at a time, and the shards of a group
    train different models meanwhile) or 'strict' (all models of a group are at one shard)."""

    def __init__(self, df: DataFrame, work: Work, mode: str, p: int, rule: str | None, placement: str, isolation: str, curves: bool, fused: bool):
        self.df, self.work, self.mode, self.p, self.isolation, self.curves, self.fused = df, work, mode, p, isolation, curves, fused
        self.spark, self.phases, self.paths = df.sparkSession, {}, []
        self.folder = scratch(self.spark, "fit")
        self.copies = min(p, len(work.configs)) if mode == "mtp" else 0
        began = time.perf_counter()
        self.df = df if "_drawn" in df.columns else B.prepared(df, work.exact)
        self.stats = write_table(group_stats(self.df), "stats")
        rule = rule or ("isolated" if work.learner.pattern == "sequential" else "relaxed")
        if mode == "gtp":
            placed = P.place_tasks(self.stats, p, "fifo" if self.stats.count() <= P.DRIVER_GROUPS else "random")
        elif mode == "mtp":
            placed = P.place_copies(self.stats, self.copies)
        elif mode in ("dp", "mop"):
            placed = P.place_shards(self.stats, p).where("n_rows > 0")
        elif placement == "wrap":
            placed = P.place_wrap(self.stats, p, rule)
        else:
            placed = P.place_even(self.stats, p)
        placed = placed.withColumn("size", F.max("hi").over(Window.partitionBy("group_id")))
        counts = placed.groupBy("group_id").agg(F.count(F.lit(1)).alias("c")).agg(F.max("c").alias("most"), F.sum("c").alias("n")).first()
        self.n_placed, self.rounds = counts.n or 0, counts.most or 0
        self.cut = mode not in ("gtp", "mtp") and self.rounds > 1
        passes = {"algebraic": 1, "sequential": max(1, self.rounds), "sampling": 4}[work.learner.pattern]
        most = max((work.epochs_of(c) for c in range(len(work.configs))), default=0)
        placed = B.with_turns(placed, max(1, most * passes) if self.cut and mode != "dp" else 1)
        if mode in ("gtp", "mtp"):
            placed = placed.withColumns({"cut": F.lit(False), "turn": F.lit(0), "n_shards": F.lit(1)})
        elif mode in ("dp", "mop"):  # every group goes by the way of cut groups, however few shards it has
            placed = placed.withColumns({"cut": F.lit(True), "turn": F.lit(-1)})
            self.cut = self.n_placed > 0
        self.placed = write_table(placed, "placement")
        self.phases["place"] = time.perf_counter() - began

    def write(self, rows: DataFrame) -> DataFrame:
        self.paths.append(f"{self.folder}/job-{len(self.paths):05d}")
        rows.write.parquet(self.paths[-1])
        return self.spark.read.schema(NOTE).parquet(self.paths[-1])

    def known(self, units: DataFrame) -> tuple[int, int]:
        """(units in training, bytes of what goes out): all that the driver learns of a job."""
        r = units.agg(F.count_if("active").alias("n"), F.coalesce(F.sum(F.octet_length("body")), F.lit(0)).alias("size")).first()
        return r.n, r.size

    def sent(self, blocks: DataFrame, units: DataFrame, size: int, shard: object | None = None) -> DataFrame:
        """Blocks with the models that go to their shard, on its first block; ``shard`` of None is all of a group's. Blocks of
        shards to which no model goes, which have no work, are left out, so they are not handed to a Python worker."""
        to = units.withColumn("shard_id", shard) if shard is not None else units.withColumn("shard_id", F.explode(F.sequence(F.lit(0), F.col("n_shards") - 1)))
        to = to.coalesce(1) if size <= BROADCAST_BYTES else to  # one task gathers what will be broadcast: no shuffle
        mail = to.groupBy("group_id", "shard_id").agg(F.collect_list(F.struct("config_id", "body")).alias("mail"))
        first = F.when(F.col("block_id") == 0, F.col("mail")).alias("mail")
        called = ~F.col("cut") | F.col("mail").isNotNull()
        if size <= BROADCAST_BYTES:
            return blocks.join(F.broadcast(mail), ["group_id", "shard_id"], "left").where(called).select(*blocks.columns, first)
        return blocks.join(mail.hint("merge"), ["group_id", "shard_id"], "left").where(called).select(*blocks.columns, first).sortWithinPartitions("group_id", "shard_id", "block_id")

    def fit(self) -> Fitted:
        work = self.work
        began = time.perf_counter()
        with compiled(self.spark):
            blocks = B.settle(self.df, self.placed, self.n_placed, self.p, work.sampling, work.exact)
            blocks.agg(F.sum("n")).first()
        try:
            self.phases["load"] = time.perf_counter() - began
            began = time.perf_counter()
            turn, units, size = 0, None, 0
            if self.cut:
                first = blocks.where("cut and shard_id = 0 and block_id = 0").withColumn("mail", F.lit(None).cast("array<struct<config_id:int,body:binary>>"))
                units = write_table(first.mapInArrow(starting(work), NOTE), "units")
                if self.mode == "dp":
                    units = self.eagerly(blocks, units)
                elif work.learner.pattern == "sequential":
                    turn, units = self.hop(blocks, units)
                else:
                    turn, units = self.accumulate(blocks, units)
                size = self.known(units)[1]
            self.phases["epochs"] = time.perf_counter() - began
            began = time.perf_counter()
            rest = blocks.where(F.col("cut") | (F.col("turn") >= turn)) if self.cut else blocks
            rest = self.sent(rest, units, size) if self.cut else rest.withColumn("mail", F.lit(None).cast("array<struct<config_id:int,body:binary>>"))
            self.write(rest.mapInArrow(Task(work, self.curves, self.fused, self.copies, last=True), NOTE))
            self.phases["final"] = time.perf_counter() - began
        finally:
            blocks.unpersist()
        return self.fitted()

    def accumulate(self, blocks: DataFrame, units: DataFrame) -> tuple[int, DataFrame]:
        """Deferred accumulation: a job per pass for all groups and configurations, whole groups of the job's turn included.

        Artifacts of a shard go by one shuffle to their unit, which steps there, so a job's rows are written once.
        """
        work, turn, (active, size) = self.work, 0, self.known(units)
        most, units_n = max(work.epochs_of(c) for c in range(len(work.configs))), active
        while active:
            rows = self.sent(blocks.where(F.col("cut") | (F.col("turn") == turn)), units.where("active"), size)
            both = rows.mapInArrow(Task(work, self.curves, self.fused), NOTE).unionByName(units)
            met = both.repartition(self.tasks_of(units_n), "group_id", "config_id").sortWithinPartitions("group_id", "config_id", "kind", "shard_id")
            units = self.write(met.mapInArrow(stepping(work), NOTE)).where("kind = 'unit'")
            turn += 1
            if not work.sampling and work.stop.tol <= 0:  # a pass is an epoch, and models keep their size
                active = turn < most
            elif turn >= most and turn % LOOKS == 0:
                active, size = self.known(units)
        return turn, units

    def tasks_of(self, units: int) -> int:
        """Into how many tasks the steps of so many units go."""
        return max(1, min(units // STEP_UNITS, int(self.spark.conf.get("spark.sql.shuffle.partitions"))))

    def hop(self, blocks: DataFrame, units: DataFrame) -> tuple[int, DataFrame]:
        """Models go from shard to shard: in a round each shard of a group trains other models of it (see schedule.hops)."""
        work, turn, (active, size) = self.work, 0, self.known(units)
        most, epoch = max(work.epochs_of(c) for c in range(len(work.configs))), 0
        while active:
            for r in range(self.rounds):
                goes = F.col("active") & (F.col("n_shards") > r)
                if self.isolation == "strict":
                    shard = F.lit(r)
                else:
                    shard = F.pmod(F.pmod(F.col("config_id"), F.col("n_shards")) - r, F.col("n_shards")).cast("int")
                rows = self.sent(blocks.where(F.col("cut") | (F.col("turn") == turn)), units.where(goes), size, shard)
                units = self.write(rows.mapInArrow(Task(work, False, self.fused), NOTE).unionByName(units.where(~goes))).where("kind = 'unit'")
                turn += 1
            if self.curves:
                self.write(self.sent(blocks.where("cut"), units, size).mapInArrow(Task(work, True, last=True), NOTE).where("kind = 'score'"))
            epoch += 1
            active = self.known(units)[0] if work.stop.tol > 0 else epoch < most
        return turn, units

    def eagerly(self, blocks: DataFrame, units: DataFrame) -> DataFrame:
        """Data parallelism: a synchronised reduction on the driver for each group, configuration and pass."""
        work = self.work
        at_once = units.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.octet_length("body") + F.octet_length("state")), F.lit(0))).first()
        if at_once[1] > 8 * DRIVER_NUMBERS:
            raise ValueError("data parallelism holds its models on the driver, which these exceed; accumulate instead")
        if work.learner.pattern == "sequential":
            return self.all_reduce(blocks, units)
        done = []
        for r in sorted(units.collect(), key=lambda r: (r.group_id, r.config_id)):
            unit, c = work.unpack(r.body, r.state), r.config_id
            while unit["active"]:
                body = work.pack(unit)[0]
                task = Task(work)

                def run(batches: Iterator[pa.RecordBatch], task=task, c=c, body=body) -> Iterator[pa.RecordBatch]:
                    for head, rows in B.shards(batches, work.sampling):
                        head.mail = {c: body}
                        yield B.table([x for x in task.partials(head, rows) if x[0] == "partial"], NOTE_SCHEMA)

                parts = sorted(blocks.where(F.col("group_id") == r.group_id).mapInArrow(run, NOTE).collect(), key=lambda x: x.shard_id)
                artifact = sum(pickle.loads(x.body) for x in parts)
                unit = work.advance(unit, c, artifact, sum(x.n for x in parts), sum(x.loss for x in parts))
            body, state = work.pack(unit)
            done.append(note("unit", B.Head(r.group_id, 0, r.n_shards, -1, True, 0, {}), c, unit["epoch"], False, body=body, state=state))
        return write_table(self.spark.createDataFrame(done, NOTE), "units")

    def all_reduce(self, blocks: DataFrame, units: DataFrame) -> DataFrame:
        """Data parallelism of mini-batches: all workers stand in one barrier stage, and after each batch of theirs add their
        gradients, so a step is one of the union of p batches. The stage needs p free slots, and each task holds its shard."""
        work, learner = self.work, self.work.learner
        groups = sorted(r.group_id for r in units.select("group_id").distinct().collect())
        firsts = {r.config_id: work.unpack(r.body) for r in units.where(F.col("group_id") == groups[0]).collect()} if groups else {}
        order = sorted(firsts)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            from pyspark import BarrierTaskContext

            from groupfit.operators.reduce import AllReduce

            context = BarrierTaskContext.get()
            add = AllReduce(context)
            parts = B.shards(batches)
            head, rows = next(parts, (None, None))
            for group in groups:
                x, y, n_shards = None, np.zeros(0), 1
                if head is not None and head.group_id == group:
                    x, y, valid = B.hold(rows)
                    x, y, n_shards = x[~valid], y[~valid], head.n_shards
                    head, rows = next(parts, (None, None))
                most, n_shards = (int(v) for v in add(np.array([len(y), n_shards]), np.maximum))
                theta = np.stack([firsts[c]["theta"] for c in order])
                states = [firsts[c]["state"] for c in order]
                memory = {"t": np.array([s["t"] for s in states]), "m": np.stack([s["m"] for s in states]), "v": np.stack([s["v"] for s in states])}
                done = learner.together(theta, memory, x, y, [work.configs[c] for c in order], [work.epochs_of(c) for c in order], most, add)
                if context.partitionId() == 0:
                    made = []
                    for k, c in enumerate(order):
                        unit = firsts[c] | {"theta": theta[k], "state": {"t": int(memory["t"][k]), "m": memory["m"][k], "v": memory["v"][k], "loss": 0.0}, "epoch": int(done[k]), "active": False}
                        made.append(note("unit", B.Head(group, 0, n_shards, -1, True, 0, {}), c, int(done[k]), False, body=work.pack(unit)[0]))
                    yield B.table(made, NOTE_SCHEMA)
            add.close()

        return write_table(blocks.mapInArrow(run, NOTE, barrier=True), "units")

    def fitted(self) -> Fitted:
        notes = self.spark.read.schema(NOTE).parquet(*self.paths)
        final = notes.where("kind = 'final'").groupBy("group_id", "config_id")
        n = F.sum("n")
        scores = final.agg(n.alias("n_train"), F.when(n > 0, F.sum("loss") / n).alias("loss"), F.sum("n_valid").alias("n_valid"), F.sum("n_right").alias("n_right"), F.max("theta").alias("theta"))
        models = notes.where("kind = 'final' and body is not null").select("group_id", "config_id", F.col("epoch").alias("epochs"), "theta", F.col("body").alias("model"))
        curves = notes.where("kind = 'score'").groupBy("group_id", "config_id", "epoch").agg(n.alias("n_train"), F.when(n > 0, F.sum("loss") / n).alias("loss"), F.sum("n_valid").alias("n_valid"), F.sum("n_right").alias("n_right"))
        log = notes.where("kind = 'visit'").select(F.lit(self.mode).alias("system"), "epoch", "group_id", "config_id", "worker_id", "start", "stop", F.lit("work").alias("kind"))
        tasks = notes.where("kind = 'task'").select("worker_id", "start", "stop", F.col("n").alias("cpu"), F.col("n_valid").alias("peak_kb"))
        return Fitted(scores, models, curves, log, tasks, self.placed, self.stats, self.phases, len(self.paths))


def fit(df: DataFrame, learner, configs: list[dict], epochs: int = 10, mode: str = "hybrid", p: int | None = None, rule: str | None = None, placement: str | None = None, isolation: str = "config", stop: Stop = Stop(), curves: bool = False, fused: bool = True) -> Fitted:
    """Train every configuration for every group of df (row_key, group_id, x, y, is_valid).

    ``mode``: ``hybrid`` (whole groups in place, cut groups by deferred accumulation of gradients or histograms, or by models
    that hop), ``gtp`` (a group's whole search on one worker, placed by a queue), ``mtp`` (a copy of the data on each worker,
    which has some of the configurations), ``dp`` (all groups cut over all workers, a reduction per group, configuration and
    pass; mini-batches by an all-reduce after each), ``sp`` (dp for groups of at least median size, gtp for the rest), ``mop``
    (all groups cut over all workers, models hop). ``p`` is the number of workers, by default the session's parallelism;
    ``placement`` of the hybrid is 'wrap' or 'even', by default even for boosting, whose shards then are equal; ``rule`` of
    wrapping is 'isolated' or 'relaxed', by default the one that the learner's pattern allows.
    A configuration may have its own ``epochs``. Rows without a group, features or label are left out. df may be from
    blocks.prepared, for learners that mind the order of rows with their keys.
    """
    if mode not in MODES:
        raise ValueError(f"no mode {mode}")
    df = df if "_drawn" in df.columns else df.select("row_key", "group_id", "x", "y", "is_valid")
    p = p or df.sparkSession.sparkContext.defaultParallelism
    work = Work(learner, configs, epochs, stop)
    if mode == "sp":
        began = time.perf_counter()
        df = df if "_drawn" in df.columns else B.prepared(df, work.exact)
        flags = large_groups(write_table(group_stats(df), "stats")).select("group_id", "is_large")
        both, read = df.join(flags, "group_id"), time.perf_counter() - began
        large, small = (Run(both.where(F.col("is_large") == k).drop("is_large"), work, m, p, None, "wrap", "config", curves, fused).fit() for k, m in ((1, "dp"), (0, "gtp")))
        each = {name: getattr(large, name).unionByName(getattr(small, name)) for name in ("scores", "models", "curves", "log", "tasks", "placement", "stats")}
        return Fitted(**each, phases={k: large.phases[k] + small.phases[k] + (read if k == "place" else 0.0) for k in large.phases}, jobs=large.jobs + small.jobs)
    placement = placement or ("even" if work.sampling else "wrap")
    return Run(df, work, mode, p, rule, placement, isolation, curves, fused).fit()


def fit_grouped(df: DataFrame, learner, configs: list[dict], epochs: int = 10, mode: str = "hybrid", p: int | None = None, rule: str | None = None, placement: str | None = None) -> DataFrame:
    """Per group and configuration: n_train, mean training loss, n_valid, n_right, theta (of trees: the leaf values). See fit.

    ``serial`` trains one model after the other in one task, by code of its own that shares none with the other modes.
    """
    if mode == "serial":
        from groupfit.operators.serial import fit_serial

        return fit_serial(df, learner, configs, epochs)
    return fit(df, learner, configs, epochs, mode, p, rule, placement).scores


def pilot(df: DataFrame, learner, config: dict, group_id: int) -> float:
    """Seconds that one configuration takes for an epoch of all rows, scaled from a run on one group, which a worker holds."""
    one = fit(df.where(F.col("group_id") == group_id), learner, [config], 1, "gtp", 1)
    spent = one.log.agg(F.sum(F.col("stop") - F.col("start"))).first()[0] or 0
    part = one.stats.agg(F.sum("n_rows")).first()[0] or 0
    whole = df.where("group_id is not null").count()
    return spent / 1e6 * whole / part if part else 0.0


def best_per_group(scores: DataFrame) -> DataFrame:
    """The configuration with most right held-out rows, then least loss, then lowest number; a loss that is no number is last."""
    loss = F.coalesce(F.nanvl("loss", F.lit(float("inf"))), F.lit(float("inf")))
    w = Window.partitionBy("group_id").orderBy(F.desc("n_right"), loss, "config_id")
    return scores.withColumn("_k", F.row_number().over(w)).where("_k = 1").drop("_k")


def accuracy_cdf(best: DataFrame) -> DataFrame:
    """Groups by held-out accuracy and the share of groups at or below; groups without held-out rows are left out."""
    acc = best.where("n_valid > 0").withColumn("accuracy", F.col("n_right") / F.col("n_valid"))
    each = acc.groupBy("accuracy").agg(F.count(F.lit(1)).alias("k"))
    # One row per distinct accuracy is ordered as a whole; there are at most as many as group sizes allow.
    below = F.sum("k").over(Window.orderBy("accuracy").rowsBetween(Window.unboundedPreceding, 0)) / F.sum("k").over(Window.partitionBy())
    return acc.join(each.select("accuracy", below.alias("cdf")), "accuracy").select("group_id", "accuracy", "cdf")


def learning_curve(curves: DataFrame, stats: DataFrame) -> DataFrame:
    """Epoch by epoch, the best loss and accuracy of the largest group (of equals, the least id)."""
    top = stats.agg(F.max(F.struct("n_rows", -F.col("group_id"))).alias("t")).select((-F.col("t.col2")).alias("group_id"))
    rows = curves.join(F.broadcast(top), "group_id")
    return rows.groupBy("group_id", "epoch").agg(F.min("loss").alias("loss"), F.max(F.when(F.col("n_valid") > 0, F.col("n_right") / F.col("n_valid"))).alias("accuracy"))
