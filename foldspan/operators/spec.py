"""Aggregates declared in SQL expressions: phases over a private state, and windows to run them on.

An ``AggregateSpec`` names, for every field of its state, SQL text for the first row (``init``, over the inputs) and for each
later row (``step``, over the inputs and the old fields; all fields change at once).  ``emit`` gives rows while input
still arrives, ``finish`` when it has ended, ``revise`` takes the place of ``step`` once a window is full and may also read
aggregates of the rows that just left it: ``sum``, ``min`` or ``max`` of ``expired.x``, where x is an input or a field (then its
``init`` over that row), and ``count(expired.*)``.  A sum over no expired row is null, so specifications coalesce it.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field
from enum import Enum

WORD = r"[A-Za-z_][A-Za-z0-9_]*"
QUOTED = r"""'(?:[^'\\]|\\.|'')*'|"(?:[^"\\]|\\.|"")*"|`[^`]*`"""
NUMBER = r"\d+(?:\.\d*)?(?:[eE][+-]?\d+)?(?:BD|bd|[LSYDFlsydf])?\b"
TOKEN = re.compile(rf"{QUOTED}|{WORD}(?=\s*\()|{WORD}(?:\.(?:{WORD}|\*))?|{NUMBER}|<=>|<=|>=|<>|!=|==|\|\||->|\s+|.", re.S)


class SpecError(ValueError):
    """A specification that is not well formed, or that a lowering cannot run."""


class Kind(Enum):
    BLOCKING = "blocking"
    NON_BLOCKING = "non-blocking"
    BOTH = "emits and finishes"


def names_in(sql: str) -> set[str]:
    """Identifiers of an expression, functions and quoted text left out."""
    out = set()
    for m in TOKEN.finditer(sql):
        t = m.group(0)
        if re.match(r"[A-Za-z_]", t) and not re.match(r"\s*\(", sql[m.end() :]):
            out.add(t.lower())
    return out


def rename(sql: str, to: dict[str, str]) -> str:
    """Replace identifiers; quoted text and function names stay."""
    low = {k.lower(): v for k, v in to.items()}
    out, at = [], 0
    for m in TOKEN.finditer(sql):
        t = m.group(0)
        if re.match(r"[A-Za-z_]", t) and t.lower() in low and not re.match(r"\s*\(", sql[m.end() :]):
            out += [sql[at : m.start()], low[t.lower()]]
            at = m.end()
    return "".join(out) + sql[at:]


def squeeze(sql: str) -> str:
    """One spelling of an expression: its tokens, letter case and blanks aside.  Quoted text stays as it is."""
    return " ".join(t if t[0] in "'\"`" else t.lower() for t in TOKEN.findall(sql) if not t.isspace())


@dataclass(frozen=True)
class AggregateSpec:
    """See the module.  ``inputs`` and ``state`` are DDL ("x double, y int"); ``emit`` is (condition, {output: SQL})."""

    name: str
    inputs: str
    state: str
    init: dict[str, str]
    step: dict[str, str]
    emit: tuple[str, dict[str, str]] | None = None
    finish: dict[str, str] | None = None
    revise: dict[str, str] | None = None
    result: dict[str, str] | None = None  # outputs on a window; the finish outputs if left out
    emit_on_init: bool = False

    def __post_init__(self):
        fields = set(self.fields)
        for phase in (self.init, self.step, self.revise or {}):
            if phase and set(phase) != fields:
                raise SpecError(f"{self.name}: a phase sets {sorted(phase)}, the state has {sorted(fields)}")
        if fields & {c.lower() for c in self.columns}:
            raise SpecError(f"{self.name}: a field has the name of an input")
        for f, sql in self.init.items():
            if names_in(sql) & fields:
                raise SpecError(f"{self.name}: init of {f} reads the state")
        if not self.emit and not self.finish:
            raise SpecError(f"{self.name}: it returns nothing")

    @staticmethod
    def _ddl(text: str) -> dict[str, str]:
        parts, depth, at = [], 0, 0
        for i, c in enumerate(text):
            depth += (c in "(<") - (c in ")>")
            if c == "," and not depth:
                parts.append(text[at:i])
                at = i + 1
        parts.append(text[at:])
        return dict(p.strip().split(None, 1) for p in parts if p.strip())

    @property
    def columns(self) -> dict[str, str]:
        return self._ddl(self.inputs)

    @property
    def fields(self) -> dict[str, str]:
        return self._ddl(self.state)

    @property
    def window_result(self) -> dict[str, str]:
        if not (self.result or self.finish):
            raise SpecError(f"{self.name}: it has no outputs for a window")
        return self.result or self.finish

    def statement_count(self) -> int:
        """One for each phase that sets the state, one for each that returns rows."""
        return sum(map(bool, (self.init, self.step, self.revise, self.emit, self.finish)))


@dataclass(frozen=True)
class Traits:
    kind: Kind
    #: field -> (how rows combine, expression over the inputs), for fields whose fold is order-free
    combine: dict[str, tuple[str, str]] = field(default_factory=dict)
    mergeable: bool = False
    invertible: bool = False
    #: Whether the revise phase, if there is one, says no more than that expired rows are taken out of sums again.
    plain_revise: bool = True
    #: Whether sums are exact (whole numbers, decimals), so that what was taken out leaves nothing behind.
    exact: bool = True


def analyse(spec: AggregateSpec) -> Traits:
    """What may be done with a specification.  The test is conservative: only fields of the plain forms ``f + g(x)``,
    ``least(f, g(x))``, ``greatest(f, g(x))``, ``f and g(x)``, ``f or g(x)`` whose first value is that same g(x) combine freely."""
    kind = Kind.BOTH if spec.emit and spec.finish else Kind.NON_BLOCKING if spec.emit else Kind.BLOCKING
    combine, fields = {}, {f.lower() for f in spec.fields}
    for f, sql in spec.step.items():
        forms = [("sum", rf"{f}\s*\+\s*(.+)"), ("min", rf"least\(\s*{f}\s*,(.+)\)"), ("max", rf"greatest\(\s*{f}\s*,(.+)\)"), ("every", rf"{f}\s+and\s+(.+)"), ("any", rf"{f}\s+or\s+(.+)")]
        for how, form in forms:
            m = re.fullmatch(form, sql.strip(), re.I | re.S)
            if not m:
                continue
            part = m[1].strip()
            # "f + a - b" adds a - b, but "f and a or b" is no conjunction.
            whole = how == "sum" or how in ("min", "max") and _one_argument(part) or not re.search(r"\b(and|or)\b", part, re.I)
            if whole and not names_in(part) & fields and squeeze(part) == squeeze(spec.init[f]):
                combine[f] = (how, part)
            break
    every = set(combine) == set(spec.fields)
    sums = every and all(h == "sum" for h, _ in combine.values())
    revise = {f: squeeze(sql) for f, sql in (spec.revise or {}).items()}
    plain = not revise or sums and all(revise[f] in {squeeze(f"{f} + {g} - coalesce(sum(expired.{f}), {zero})") for zero in ("0", "0L", "0D")} for f, (_, g) in combine.items())
    exact = all(re.match(r"(big|small|tiny)?int|long|decimal", kind_, re.I) for kind_ in spec.fields.values())
    return Traits(kind, combine, every, sums, plain, exact)


def _one_argument(sql: str) -> bool:
    depth = 0
    for c in sql:
        depth += (c == "(") - (c == ")")
        if depth < 0 or c == "," and not depth:
            return False
    return True


@dataclass(frozen=True)
class WindowSpec:
    """The last ``rows`` rows (this one and the ``rows - 1`` before) or those within ``span`` back ([t - span, t]); the filter
    ``where`` comes before the window.  ``warmup``: 'partial' returns a row from the first, 'silent' from the row that
    fills the window, 'literal' from the first row that pushes another out."""

    rows: int | None = None
    span: str | None = None
    partition_by: tuple[str, ...] = ()
    where: str | None = None
    warmup: str = "partial"

    def __post_init__(self):
        if (self.rows is None) == (self.span is None):
            raise SpecError("a window has either rows or a span")
        if self.rows is not None and self.rows < 1:
            raise SpecError("a window holds at least one row")
        if self.warmup not in ("partial", "silent", "literal"):
            raise SpecError(f"unknown warmup {self.warmup!r}")
