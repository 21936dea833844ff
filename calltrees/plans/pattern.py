"""Path patterns: lists of (quantifier, test) steps, in list, chained and text form, and their bit layout.

A quantifier is a number (exactly that many nodes), ``.`` (one), ``?``, ``*``, ``+`` or a pair (least, most).  A test is
None (always true), a dict of attribute tests, or a function of columns.
"""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

Test = Callable[[Callable[[str], Column]], Column]
MANY = -1
#: Slots of a pattern, so that all of them and the accepting bit fit a BIGINT.
MOST_SLOTS = 61
_COMPARE = re.compile(r"\s*(<=|>=|==|!=|<|>)\s*(-?[0-9.]+)\s*$")


def _bounds(quantifier) -> tuple[int, int]:
    if isinstance(quantifier, tuple):
        lo, hi = quantifier
        hi = MANY if hi is None else hi
    elif isinstance(quantifier, int) and not isinstance(quantifier, bool):
        lo = hi = quantifier
    else:
        lo, hi = {".": (1, 1), "?": (0, 1), "*": (0, MANY), "+": (1, MANY)}[quantifier]
    if lo < 0 or (hi != MANY and hi < max(lo, 1)):
        raise ValueError(f"a step can't take {quantifier!r} nodes")
    return lo, hi


def attr_test(key: str, value) -> Test:
    """Equality, a comparison such as '< 50', a list of values, a compiled regular expression, a (low, high) range, or None for null."""

    def test(col: Callable[[str], Column]) -> Column:
        c = col(key)
        if value is None:
            return c.isNull()
        if isinstance(value, list):
            return c.isin(value)
        if isinstance(value, tuple):
            return c.between(*value)
        if isinstance(value, re.Pattern):
            return c.rlike(value.pattern)
        if isinstance(value, str) and (m := _COMPARE.match(value)):
            number = float(m[2]) if "." in m[2] else int(m[2])
            return {"<": c < number, "<=": c <= number, ">": c > number, ">=": c >= number, "==": c == number, "!=": c != number}[m[1]]
        return c == value

    return test


def test_of(spec) -> Test:
    if spec is None:
        return lambda col: F.lit(True)
    if isinstance(spec, dict):
        tests = [attr_test(k, v) for k, v in spec.items()]

        def every(col: Callable[[str], Column]) -> Column:
            out = F.lit(True)
            for t in tests:
                out = out & t(col)
            return out

        return every
    return spec


def both(a, b) -> Test:
    a, b = test_of(a), test_of(b)
    return lambda col: a(col) & b(col)


def either(a, b) -> Test:
    a, b = test_of(a), test_of(b)
    return lambda col: a(col) | b(col)


def negated(a) -> Test:
    a = test_of(a)
    return lambda col: ~a(col)


@dataclass(frozen=True)
class Step:
    lo: int
    hi: int
    test: Test
    plain: bool = False  # whether the test is always true


@dataclass(frozen=True)
class Layout:
    """One bit for each slot; slot q's next one is q + 1, or q itself where it loops; optional ones may be passed over."""

    slots: tuple[int, ...]  # the step of each slot
    loop: int
    optional: int
    longest: int  # of the runs of optional slots

    @property
    def accept(self) -> int:
        return 1 << len(self.slots)

    def closed(self, states: int) -> int:
        for _ in range(self.longest):
            states |= (states & self.optional) << 1
        return states


@dataclass(frozen=True)
class PathPattern:
    """A node is kept by a pattern if it lies on a chain of callers and callees that the whole pattern consumes."""

    steps: tuple[Step, ...]

    @classmethod
    def from_list(cls, items: list) -> PathPattern:
        """Items: a dict or function (one node), a quantifier (any node), or a (quantifier, test) pair."""
        pattern = None
        for item in items:
            if isinstance(item, tuple) and len(item) == 2 and (item[1] is None or isinstance(item[1], dict) or callable(item[1])):
                quantifier, spec = item
            elif isinstance(item, dict) or callable(item):
                quantifier, spec = ".", item
            else:
                quantifier, spec = item, None
            pattern = cls.start(quantifier, spec) if pattern is None else pattern.then(quantifier, spec)
        if pattern is None:
            raise ValueError("a pattern needs a step")
        return pattern

    @classmethod
    def start(cls, quantifier=".", test=None) -> PathPattern:
        return cls((Step(*_bounds(quantifier), test_of(test), test is None),))

    def then(self, quantifier=".", test=None) -> PathPattern:
        return PathPattern((*self.steps, Step(*_bounds(quantifier), test_of(test), test is None)))

    def simplified(self) -> PathPattern:
        """Two neighbouring unbounded steps that take any node are one."""
        out: list[Step] = []
        for s in self.steps:
            if out and s.plain and out[-1].plain and s.hi == MANY and out[-1].hi == MANY:
                out[-1] = Step(out[-1].lo + s.lo, MANY, s.test, True)
            else:
                out.append(s)
        return PathPattern(tuple(out))

    def layout(self) -> Layout:
        slots: list[int] = []
        loop = optional = 0
        for k, s in enumerate(self.steps):
            slots += [k] * s.lo
            if s.hi == MANY:
                loop |= 1 << len(slots)
                optional |= 1 << len(slots)
                slots.append(k)
            else:
                for _ in range(s.hi - s.lo):
                    optional |= 1 << len(slots)
                    slots.append(k)
        if len(slots) > MOST_SLOTS:
            raise ValueError(f"{len(slots)} slots; {MOST_SLOTS} at most")
        runs = [len(r) for r in re.findall("1+", f"{optional:b}")]
        return Layout(tuple(slots), loop, optional, max(runs, default=0))

    def mask(self, col: Callable[[str], Column]) -> Column:
        """Which slots' tests a node passes, as bits; a null test fails."""
        layout = self.layout()
        out = F.lit(0).cast("long")
        for k, s in enumerate(self.steps):
            bits = sum(1 << q for q, step in enumerate(layout.slots) if step == k)
            if bits:
                out = out.bitwiseOR(F.when(F.coalesce(s.test(col), F.lit(False)), F.lit(bits).cast("long")).otherwise(F.lit(0).cast("long")))
        return out


_TOKEN = re.compile(r"\s*(->|\[[^\]]*\]|'(?:[^'\\]|\\.)*'|[A-Za-z_]\w*|<=|>=|!=|=~|=|<|>|-?[0-9]+(?:\.[0-9]+)?|\band\b)")


def parse_pattern(text: str) -> PathPattern:
    """``name='x' -> [*] cents<50 and kind='type' -> [+]``: steps between arrows, each an optional [quantifier] and tests joined by ``and``."""
    steps = []
    for part in re.split(r"->(?=(?:[^']*'[^']*')*[^']*$)", text):
        tokens, at = [], 0
        part = part.strip()
        while at < len(part):
            m = _TOKEN.match(part, at)
            if not m:
                raise ValueError(f"can't read {part[at:]!r}")
            tokens.append(m[1])
            at = m.end()
        quantifier: object = "."
        if tokens and tokens[0].startswith("["):
            inner = tokens.pop(0)[1:-1].strip()
            if re.fullmatch(r"[0-9]+", inner):
                quantifier = int(inner)
            elif m := re.fullmatch(r"([0-9]+)\s*,\s*([0-9]*)", inner):
                quantifier = (int(m[1]), int(m[2]) if m[2] else None)
            else:
                quantifier = inner
        elif not tokens:
            raise ValueError("an empty step")
        test = None
        while tokens:
            if len(tokens) < 3:
                raise ValueError(f"an unfinished test in {part!r}")
            key, op, raw = tokens[:3]
            tokens = tokens[3:]
            value = raw[1:-1].replace("\\'", "'") if raw.startswith("'") else (float(raw) if "." in raw else int(raw))
            one = attr_test(key, re.compile(value)) if op == "=~" else attr_test(key, value) if op == "=" else attr_test(key, f"{op} {value}") if not isinstance(value, str) else negated(attr_test(key, value))
            test = one if test is None else both(test, one)
            if tokens and tokens[0] == "and":
                tokens = tokens[1:]
        steps.append((quantifier, test))
    return PathPattern.from_list(steps)
