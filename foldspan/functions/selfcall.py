"""Aggregates over tables of their own, written as SQL statements, that call other aggregates and themselves.

    aggregate classify(rec bigint, col string, val string, y bigint) {
      keep part;
      summary = select col, val, sum(y) as yes, sum(1 - y) as no from part group by col, val;
      best    = select least_pair(col, g).key as col from scored;
      return select col from best;
      call select rec, col, val, y from part join cut using (rec) group by branch;
    }

``keep`` names the table that holds the rows of a call.  ``name = select ..`` fills a table of the call's state, which later
statements query.  ``return`` gives rows to the caller.  ``call`` passes rows to further calls of the same aggregate, one for
each value of its ``group by`` (all in one call without it); ``call once (k, ..)`` leaves out rows whose k were passed before,
in any call.  Statements read the call's own tables, stored tables given by name, and call aggregates of ``load_program`` by
``name(args)``, a struct of what they finish with.

A call at a time would be a job a node.  Here all calls of one depth run together: every table of the state has the call as
one more column, by which statements also group and join, so a statement is one distributed query a level.  The recursion
ends when no rows are passed on.
"""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from foldspan.functions.program import HEAD, _closing, _split
from foldspan.operators.spec import AggregateSpec, SpecError, analyse, rename
from foldspan.plans.fixpoint import NotSettled, cut
from foldspan.plans.lower import COMBINE

CALL = "call__"
CLAUSES = ("select", "from", "where", "group by", "having")
AGGREGATE = re.compile(r"\b(sum|min|max|count|avg|min_by|max_by|bool_and|bool_or|collect_list|collect_set)\s*\(", re.I)


@dataclass(frozen=True, eq=False)
class Statement:
    kind: str  # keep, table, return, call
    name: str
    clauses: dict = field(default_factory=dict)
    once: tuple[str, ...] = ()


@dataclass(frozen=True)
class SelfCalling:
    name: str
    inputs: dict[str, str]
    statements: tuple[Statement, ...]

    def statement_count(self) -> int:
        return len(self.statements)


def _clauses(sql: str) -> dict[str, str]:
    """The clauses of a select, split at the keywords outside of quotes and brackets."""
    marks, depth, at = [], 0, 0
    for m in re.finditer(r"'(?:[^'\\]|\\.|'')*'|[()]|\b(?:select|from|where|group\s+by|having)\b", sql, re.I):
        t = m.group(0).lower()
        depth += (t == "(") - (t == ")")
        if depth == 0 and t[0] not in "'()":
            marks.append((" ".join(t.split()), m.start(), m.end()))
    out = {}
    for (name, _, start), (_, end, _) in zip(marks, [*marks[1:], ("", len(sql), 0)], strict=True):
        out[name] = sql[start:end].strip()
    if list(out)[:2] != ["select", "from"] or sql[: marks[0][1]].strip() or [c for c in CLAUSES if c in out] != list(out):
        raise SpecError(f"not a select of this language: {sql!r}")
    return out


def load_selfcalling(text: str) -> SelfCalling:
    """Read one aggregate."""
    text = re.sub(r"--[^\n]*", "", text)
    head = HEAD.match(text)
    if not head:
        raise SpecError("expected an aggregate")
    end = _closing(text, head.end() - 1, "()")
    body = text.find("{", end)
    if body < 0:
        raise SpecError(f"{head[1]} has no body")
    out = []
    for part in _split(text[body + 1 : _closing(text, body, "{}")], ";"):
        part = part.strip()
        if m := re.fullmatch(r"keep\s+(\w+)", part, re.I):
            out.append(Statement("keep", m[1].lower()))
        elif m := re.fullmatch(r"return\s+(select\b.*)", part, re.I | re.S):
            out.append(Statement("return", "", _clauses(m[1])))
        elif m := re.fullmatch(r"call\s+(?:once\s*\(([^)]*)\)\s*)?(select\b.*)", part, re.I | re.S):
            out.append(Statement("call", "", _clauses(m[2]), tuple(c.strip() for c in (m[1] or "").split(",") if c.strip())))
        elif m := re.fullmatch(r"(\w+)\s*=\s*(select\b.*)", part, re.I | re.S):
            out.append(Statement("table", m[1].lower(), _clauses(m[2])))
        else:
            raise SpecError(f"no such statement: {part[:50]!r}")
    kinds = [s.kind for s in out]
    if kinds.count("keep") != 1 or kinds[0] != "keep" or kinds.count("return") != 1 or kinds.count("call") > 1:
        raise SpecError(f"{head[1]} needs keep first, one return and at most one call")
    return SelfCalling(head[1], AggregateSpec._ddl(text[head.end() : end]), tuple(out))


def expand_calls(sql: str, specs: dict[str, AggregateSpec]) -> str:
    """Calls of aggregates by name, written out as the built-in aggregates they merge by."""
    for name, spec in specs.items():
        while m := re.search(rf"\b{name}\s*\(", sql, re.I):
            end = _closing(sql, m.end() - 1, "()")
            args = [a.strip() for a in _split(sql[m.end() : end], ",")]
            traits = analyse(spec)
            if not traits.mergeable or not spec.finish or len(args) != len(spec.columns):
                raise SpecError(f"{name} cannot be called here: it must merge, finish and take {len(spec.columns)} values")
            given = {c: f"({a})" for c, a in zip(spec.columns, args, strict=True)}
            state = {f: "(" + COMBINE[how].format(rename(part, given)) + ")" for f, (how, part) in traits.combine.items()}
            made = ", ".join(f"'{k}', {_fields(v, state)}" for k, v in spec.finish.items())
            sql = f"{sql[: m.start()]}named_struct({made}){sql[end + 1 :]}"
    return sql


def _fields(sql: str, state: dict[str, str]) -> str:
    """``rename`` for names that may have a part behind a dot."""
    for f, to in state.items():
        sql = re.sub(rf"\b{f}\b(?!\s*\()", lambda m, to=to: to, sql)
    return sql


def _lifted(s: Statement, specs: dict, own: set[str]) -> tuple[str, str | None]:
    """(SQL of a statement for all calls together, its group by)."""
    c = {k: expand_calls(v, specs) for k, v in s.clauses.items()}
    inner = re.findall(r"\b(?:from|join)\s+(\w+)", "from " + c["from"], re.I)
    first = next((t for t in inner if t.lower() in own), None)
    if first is None:
        raise SpecError(f"a statement reads no table of its call: {s.clauses['from']!r}")
    using = lambda m: f"{m[1]} {m[2]} using ({CALL}, {m[3]})" if m[2].lower() in own else m[0]
    source = re.sub(r"\b(join)\s+(\w+)\s+using\s*\(([^)]*)\)", using, c["from"], flags=re.I)
    group = c.get("group by")
    grouped = s.kind != "call" and (group is not None or AGGREGATE.search(c["select"]))
    call = CALL if re.search(r"\busing\s*\(", source, re.I) else f"{first}.{CALL}"
    branch = f", cast({group} as string) as branch__" if s.kind == "call" and group else ""
    sql = f"select {call} as {CALL}{branch}, {c['select']} from {source}" if not c["select"].lower().startswith("distinct") else f"select distinct {call} as {CALL}{branch}, {c['select'][8:]} from {source}"
    if "where" in c:
        sql += f" where {c['where']}"
    if grouped:
        sql += f" group by {call}" + (f", {group}" if group else "")
    if "having" in c:
        sql += f" having {c['having']}"
    return sql, group


def run_selfcalling(program: SelfCalling, rows: DataFrame, tables: dict[str, DataFrame] | None = None, calls: dict[str, AggregateSpec] | None = None, max_depth: int = 100) -> DataFrame:
    """Rows that the calls return: path (the call's group values from the first call on, each behind a "/"), depth, and what
    ``return`` selects.  ``rows`` are passed to the first call; rows and tables may hold nulls, an empty input returns
    nothing.  Lineage is cut at each depth."""
    spark, specs = rows.sparkSession, calls or {}
    own = {s.name for s in program.statements if s.kind in ("keep", "table")}
    keep = program.statements[0].name
    columns = list(program.inputs)
    tag = uuid.uuid4().hex[:8]
    views = {t.lower(): f"{t}__{tag}" for t in [*own, *(tables or {})]}
    for name, df in (tables or {}).items():
        df.createOrReplaceTempView(views[name.lower()])
    sql = {s: _lifted(s, specs, own) for s in program.statements[1:]}

    def named(text: str) -> str:
        """Tables by the names of their views; columns are read through the old name as an alias."""
        return re.sub(r"\b(from|join)\s+(\w+)\b(?!\s*\()", lambda m: f"{m[1]} {views[m[2].lower()]} {m[2]}" if m[2].lower() in views else m[0], text, flags=re.I)

    reads = {t: sum(len(re.findall(rf"\b(?:from|join)\s+{t}\b", q, re.I)) for q, _ in sql.values()) for t in own}
    now = cut(rows.select(F.lit("").alias(CALL), *[F.col(c).cast(k).alias(c) for c, k in program.inputs.items()]))
    passed = now if any(s.once for s in program.statements) else None
    found, depth = None, 0
    while not now.isEmpty():
        if depth > max_depth:
            raise NotSettled(f"{program.name} still calls itself at depth {depth}")
        now.createOrReplaceTempView(views[keep])
        later = None
        for s in program.statements[1:]:
            got = spark.sql(named(sql[s][0]))
            if s.kind == "table":
                (cut(got) if reads[s.name] > 1 else got).createOrReplaceTempView(views[s.name])
            elif s.kind == "return":
                part = cut(got.withColumnRenamed(CALL, "path").withColumn("depth", F.lit(depth)))
                found = part if found is None else found.unionByName(part)
            else:
                path = F.concat(CALL, F.lit("/"), "branch__") if sql[s][1] else F.lit("")
                later = got.select(path.alias(CALL), *columns)
                if s.once:
                    later = cut(later.dropDuplicates(list(s.once)).join(passed.select(*s.once), list(s.once), "left_anti").select(CALL, *columns))
                    passed = passed.unionByName(later)
        if later is None:
            break
        now, depth = cut(later), depth + 1
    for v in views.values():
        spark.catalog.dropTempView(v)
    if found is None:
        return _nothing(spark, program, sql, views, named, keep)
    return found


def _nothing(spark, program, sql, views, named, keep) -> DataFrame:
    """No rows, in the columns that the program would return."""
    spark.createDataFrame([], ", ".join([f"{CALL} string", *(f"{c} {k}" for c, k in program.inputs.items())])).createOrReplaceTempView(views[keep])
    out = None
    for s in program.statements[1:]:
        got = spark.sql(named(sql[s][0])) if s.kind != "call" else None
        if s.kind == "table":
            got.createOrReplaceTempView(views[s.name])
        elif s.kind == "return":
            out = cut(got.withColumnRenamed(CALL, "path").withColumn("depth", F.lit(0)))
    return out
