"""Stateful processors: aggregates and windows on streams, with shared readers and buffers.

A processor keeps, for each partition key, the fields of its queries in one value and the rows still inside the largest window
in a map by number, so a micro-batch writes the rows that came and removes those that left, whatever the window holds.  A count
window's buffer has a fixed bound, a span's grows and shrinks with the rate of rows.

Rows of a key are taken in order of (time, id).  A row waits until the latest time seen of its key is ``delay`` later, so rows
that are out of order by no more than that are put in order; the last ones wait for rows to come.  Without a delay nothing
waits.  A row older than what has been taken is late: it enters no window and is counted (column late: so far, of its key).
"""

from __future__ import annotations

import pickle
import re
from collections.abc import Iterator, Mapping
from dataclasses import dataclass
from datetime import timedelta

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from foldspan.operators.spec import AggregateSpec, SpecError, WindowSpec, squeeze
from foldspan.plans.lower import Phases
from foldspan.plans.pyeval import compile_sql

UNITS = {"microsecond": 1e-6, "millisecond": 1e-3, "second": 1, "minute": 60, "hour": 3600, "day": 86400, "week": 604800}
EXPIRED = re.compile(r"(sum|min|max|count)\s*\(\s*expired\.(\w+|\*)\s*\)", re.I)


def seconds(span: str) -> float:
    n, unit = span.split()
    return float(n) * UNITS[unit.rstrip("s").lower()]


class WindowRun:
    """One query's fields over a buffer of rows that it may share."""

    def __init__(self, spec: AggregateSpec, window: WindowSpec):
        self.window, self.spec = window, spec
        comp = lambda d: {k: compile_sql(v) for k, v in (d or {}).items()}
        self.init, self.step, self.result = comp(spec.init), comp(spec.step), comp(spec.window_result)
        self.revise = comp({f: EXPIRED.sub(lambda m: f"expired_{m[1].lower()}_{'rows' if m[2] == '*' else m[2].lower()}", s) for f, s in (spec.revise or {}).items()})
        self.reads = sorted({(m[1].lower(), m[2].lower()) for s in (spec.revise or {}).values() for m in EXPIRED.finditer(s)})
        self.length = seconds(window.span) if window.span else None

    def _expired(self, rows: list[dict]) -> dict:
        out = {}
        for how, what in self.reads:
            if what == "*":
                out["expired_count_rows"] = len(rows)
                continue
            values = [v for v in ((self.init[what](r) if what in self.init else r.get(what)) for r in rows) if v is not None]
            out[f"expired_{how}_{what}"] = len(values) if how == "count" else (({"sum": sum, "min": min, "max": max}[how])(values) if values else None)
        return out

    def push(self, state: dict, rows: Mapping[int, dict], now: int) -> dict | None:
        """Row ``now`` arrives; ``rows`` has it and all rows still in the window by number.  ``state``: fields, start (first row
        still in), seen, since."""
        row = rows[now]
        start = new_start = state.get("start", now)
        if self.length is None:
            new_start = max(start, now - self.window.rows + 1)
        else:
            limit = row["__at"] - timedelta(seconds=self.length)
            while rows[new_start]["__at"] < limit:
                new_start += 1
        gone = [rows[i] for i in range(start, new_start)]
        seen = state["seen"] = state.get("seen", 0) + 1
        state.setdefault("since", row["__at"])
        if "fields" not in state:
            state["fields"] = {f: run(row) for f, run in self.init.items()}
        elif self.revise and (gone or self.length is not None):
            env = {**row, **state["fields"], **self._expired(gone)}
            state["fields"] = {f: run(env) for f, run in self.revise.items()}
        elif gone and not self.revise:  # nothing says how to take rows out: fold what is left
            fields = {f: run(rows[new_start]) for f, run in self.init.items()}
            for i in range(new_start + 1, now + 1):
                env = {**rows[i], **fields}
                fields = {f: run(env) for f, run in self.step.items()}
            state["fields"] = fields
        else:
            env = {**row, **state["fields"]}
            state["fields"] = {f: run(env) for f, run in self.step.items()}
        state["start"] = new_start
        size = now - new_start + 1
        if self.length is None:
            ready = {"partial": True, "silent": size >= self.window.rows, "literal": seen > self.window.rows}[self.window.warmup]
        else:
            ready = self.window.warmup == "partial" or row["__at"] - state["since"] >= timedelta(seconds=self.length)
        return {"in_window": size, **{k: run(state["fields"]) for k, run in self.result.items()}} if ready else None


def _ordered(frames: Iterator[pd.DataFrame], ts: str, row_id: str) -> list[dict]:
    got = [f for f in frames if len(f)]
    if not got:
        return []
    return pd.concat(got).sort_values([ts, row_id], kind="stable").to_dict("records")


class _Stored(dict):
    """Rows by number: those of this micro-batch in memory, earlier ones from the map state when they are asked for."""

    def __init__(self, state):
        super().__init__()
        self.state = state

    def __missing__(self, n: int) -> dict:
        row = self[n] = pickle.loads(self.state.getValue((n,))[0])  # noqa: S301
        return row


class HubProcessor(StatefulProcessor):
    """Windows of several queries over one buffer for each key.  ``queries``: for each group (the first key column) its queries;
    ``returned``: columns of the row to return."""

    def __init__(self, queries: list[list[tuple[str, AggregateSpec, WindowSpec]]], returned: list[str], ts: str, row_id: str, columns: list[str], outputs: list[str], delay: float = 0.0, ttl_ms: int | None = None):
        self.queries, self.returned, self.ts, self.row_id, self.columns = queries, returned, ts, row_id, columns
        self.outputs, self.delay, self.ttl_ms = outputs, timedelta(seconds=delay), ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.runs = [[(name, WindowRun(spec, window)) for name, spec, window in group] for group in self.queries]
        self.held = handle.getValueState("held", "data binary", self.ttl_ms)
        self.rows = handle.getMapState("rows", "n long", "data binary", self.ttl_ms)

    def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
        runs = self.runs[int(key[0])]
        if self.held.exists():
            first, number, states, pending, latest, taken, late = pickle.loads(self.held.get()[0])  # noqa: S301
        else:
            first, number, states, pending, latest, taken, late = 0, 0, [{} for _ in runs], [], None, None, 0
        for row in _ordered(rows, self.ts, self.row_id):
            at = pd.Timestamp(row[self.ts]).to_pydatetime()
            if taken is not None and at < taken:
                late += 1
                continue
            latest = at if latest is None else max(latest, at)
            pending.append((at, _plain(row[self.row_id]), {c.lower(): _plain(row[c]) for c in self.columns} | {"__at": at}, {c: row[c] for c in self.returned}))
        pending.sort(key=lambda p: p[:2])
        ready = sum(p[0] <= latest - self.delay for p in pending) if pending else 0
        out, buffer, began = [], _Stored(self.rows), number
        for at, _, values, returned in pending[:ready]:
            buffer[number], taken = values, at
            for (name, run), state in zip(runs, states, strict=True):
                got = run.push(state, buffer, number)
                if got is not None:
                    out.append({"query": name, **returned, "buffered": number + 1 - first, "late": late, **got})
            number += 1
            keep = min(s["start"] for s in states)
            for gone in range(first, keep):
                buffer.pop(gone, None)
                if gone < began:
                    self.rows.removeKey((gone,))
            first = max(first, keep)
        for n in range(max(first, began), number):
            self.rows.updateValue((n,), (pickle.dumps(buffer[n]),))
        self.held.update((pickle.dumps((first, number, states, pending[ready:], latest, taken, late)),))
        columns = ["query", *self.returned, "buffered", "late", "in_window", *self.outputs]
        yield pd.DataFrame(out, columns=columns)

    def close(self) -> None:
        pass


class UdaProcessor(StatefulProcessor):
    """A non-blocking aggregate: emitted rows leave with the micro-batch that caused them."""

    def __init__(self, spec: AggregateSpec, keys: list[str], ts: str, row_id: str):
        self.spec, self.keys, self.ts, self.row_id = spec, keys, ts, row_id

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.phases = Phases(self.spec)
        self.held = handle.getValueState("held", "data binary")

    def handleInputRows(self, key, rows, timerValues):  # noqa: N802, N803
        self.phases.state = pickle.loads(self.held.get()[0]) if self.held.exists() else None  # noqa: S301
        out = []
        for row in _ordered(rows, self.ts, self.row_id):
            got = self.phases.push({c.lower(): _plain(row[c]) for c in self.spec.columns})
            if got is not None:
                out.append({**dict(zip(self.keys, key, strict=True)), self.row_id: row[self.row_id], **got})
        self.held.update((pickle.dumps(self.phases.state),))
        yield pd.DataFrame(out, columns=[*self.keys, self.row_id, *self.spec.emit[1]])

    def close(self) -> None:
        pass


def _plain(v):
    return None if v is None or v != v else v.item() if hasattr(v, "item") else v


def _with_stores(rows: DataFrame) -> DataFrame:
    """State stores ask the driver for their place, even those of a batch; Spark opens that office with the first use of the
    session's streams, which a session that has run none has not made."""
    if not rows.isStreaming:
        rows.sparkSession.streams  # noqa: B018
    return rows


def stream_uda(stream: DataFrame, spec: AggregateSpec, keys: list[str], ts: str, row_id: str, outputs: str) -> DataFrame:
    """``spec`` over each key of a stream (or of a batch): keys.., row_id and the emitted ``outputs`` (DDL)."""
    if not spec.emit:
        raise SpecError(f"{spec.name} returns rows only at the end, which a stream does not have")
    schema = ", ".join(f"{c} {stream.schema[c].dataType.simpleString()}" for c in [*keys, row_id]) + f", {outputs}"
    return _with_stores(stream).groupBy(*keys).transformWithStateInPandas(UdaProcessor(spec, keys, ts, row_id), schema, "append", "none")


@dataclass(frozen=True)
class Attached:
    name: str
    spec: AggregateSpec
    window: WindowSpec


class StreamHub:
    """One reader for many window queries; those with the same filter and partitioning share buffers.

    ``delay`` and late rows: see the module.  ``ttl`` (a span, of processing time) forgets keys that nothing is heard of."""

    def __init__(self, stream: DataFrame, ts: str, row_id: str, delay: str = "0 seconds", ttl: str | None = None):
        self.stream, self.ts, self.row_id, self.delay, self.ttl = stream, ts, row_id, seconds(delay), ttl
        self.attached: list[Attached] = []

    def attach(self, name: str, spec: AggregateSpec, window: WindowSpec) -> StreamHub:
        if any(a.name == name for a in self.attached):
            raise SpecError(f"a query {name!r} is attached already")
        self.attached.append(Attached(name, spec, window))
        return self

    def detach(self, name: str) -> StreamHub:
        """Its group's buffer falls to the next largest window."""
        self.attached = [a for a in self.attached if a.name != name]
        return self

    def plan(self) -> dict[tuple[str, tuple[str, ...]], list[Attached]]:
        """(canonical filter, partitioning) -> the queries that share a buffer."""
        groups: dict = {}
        for a in self.attached:
            groups.setdefault((squeeze(a.window.where or "true"), tuple(a.window.partition_by)), []).append(a)
        return groups

    def buffer_bound(self) -> tuple[int, int]:
        """(private, shared): rows a key's buffers hold at most, for count windows."""
        sizes = [[a.window.rows or 0 for a in g] for g in self.plan().values()]
        return sum(map(sum, sizes)), sum(map(max, sizes)) if sizes else 0

    def results(self) -> list[DataFrame]:
        """One stream for each group: query, keys.., row_id, buffered, late, in_window and the outputs (doubles)."""
        return [self._run([(g, group)]) for g, group in self.plan().items()]

    def result(self) -> DataFrame:
        """All queries in one stream, read once: the columns of ``results``, with the keys of all groups (those that are not a
        query's own hold the row's values)."""
        return self._run(list(self.plan().items()))

    def _run(self, groups: list) -> DataFrame:
        if not groups:
            raise SpecError("no query is attached")
        # A row goes to each group whose filter it passes, by the group's number and the text of its keys.
        to = []
        for i, ((_, keys), group) in enumerate(groups):
            key = F.to_json(F.struct(*[F.col(k) for k in keys]), {"ignoreNullFields": "false"}) if keys else F.lit("")
            place = F.struct(F.lit(i).alias("group__"), key.alias("key__"))
            to.append(F.when(F.expr(group[0].window.where), place) if group[0].window.where else place)
        rows = self.stream.withColumn("to__", F.explode(F.filter(F.array(*to), lambda x: x.isNotNull()))).select("*", "to__.*").drop("to__")
        every = [a for _, group in groups for a in group]
        columns = sorted({c for a in every for c in a.spec.columns})
        returned = list(dict.fromkeys([k for (_, keys), _ in groups for k in keys] + [self.row_id]))
        names = list(dict.fromkeys(n for a in every for n in a.spec.window_result))
        schema = "query string, " + ", ".join(f"{c} {rows.schema[c].dataType.simpleString()}" for c in returned) + ", buffered long, late long, in_window long, " + ", ".join(f"{n} double" for n in names)
        ttl = None if self.ttl is None else int(1000 * seconds(self.ttl))
        processor = HubProcessor([[(a.name, a.spec, a.window) for a in group] for _, group in groups], returned, self.ts, self.row_id, columns, names, self.delay, ttl)
        used = list(dict.fromkeys(["group__", "key__", *returned, self.ts, *columns]))
        return _with_stores(rows.select(*used)).groupBy("group__", "key__").transformWithStateInPandas(processor, schema, "append", "none" if ttl is None else "processingTime")
