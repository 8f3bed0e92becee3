"""What a band join asks for: r.A - c1 <= s.B <= r.A + c2."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace
from datetime import timedelta
from decimal import Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

Width = int | float | Decimal | timedelta
LEAST, MOST = -(1 << 63), (1 << 63) - 1


def _zero(c: Width) -> Width:
    return timedelta(0) if isinstance(c, timedelta) else 0


@dataclass(frozen=True)
class BandSpec:
    """Columns of the inner (left) and outer (right) relation, and the band's reach below and above the left value.

    closed says which ends belong to the band; equi lists columns of both sides that must be equal as well; residual is a further condition
    in SQL over the joined columns.  Null keys match nothing; NaN is at no distance from anything and matches nothing either.
    """

    left: str
    right: str
    c1: Width
    c2: Width
    equi: tuple[str | tuple[str, str], ...] = ()
    closed: str = "both"
    residual: str | None = None

    def __post_init__(self):
        if self.c1 + self.c2 < _zero(self.c1):
            raise ValueError(f"the band from -{self.c1} to +{self.c2} is empty")
        if self.closed not in ("both", "left", "right", "neither"):
            raise ValueError(f"closed must be both, left, right or neither, not {self.closed!r}")

    @classmethod
    def symmetric(cls, left: str, right: str, c: Width, **more) -> BandSpec:
        return cls(left, right, c, c, **more)

    @classmethod
    def of_size(cls, left: str, right: str, width: Width, **more) -> BandSpec:
        return cls(left, right, width / 2, width / 2, **more)

    def swap(self) -> BandSpec:
        """The same pairs with the other relation as the inner one."""
        other = {"left": "right", "right": "left"}.get(self.closed, self.closed)
        pairs = tuple((b, a) for a, b in self.equi_pairs)
        return replace(self, left=self.right, right=self.left, c1=self.c2, c2=self.c1, closed=other, equi=pairs)

    @property
    def equi_pairs(self) -> tuple[tuple[str, str], ...]:
        return tuple((e, e) if isinstance(e, str) else e for e in self.equi)

    @property
    def is_equality(self) -> bool:
        return self.c1 == self.c2 == _zero(self.c1) and self.closed == "both"

    def predicate(self, a: Column, b: Column) -> Column:
        """The canonical form, as every oracle writes it."""
        c1, c2 = _literal(self.c1), _literal(self.c2)
        low = a - c1 <= b if self.closed in ("both", "left") else a - c1 < b
        high = b <= a + c2 if self.closed in ("both", "right") else b < a + c2
        return low & high

    def resolve(self, r: DataFrame, s: DataFrame) -> Domain:
        kinds = [df.select(F.col(c)).schema[0].dataType for df, c in ((r, self.left), (s, self.right))]
        return Domain(*kinds, self)


def _literal(c: Width) -> Column:
    return F.lit(c) if not isinstance(c, timedelta) else F.expr(f"make_dt_interval({c.days}, 0, 0, {c.seconds}.{c.microseconds:06d})")


_ATOM = r"([A-Za-z_]\w*)\.([A-Za-z_]\w*)"
_NUMBER = r"([\d.]+(?:e[+-]?\d+)?|interval\s+'?[\d.]+'?\s+(?:microsecond|millisecond|second|minute|hour|day)s?)"
_BETWEEN = re.compile(rf"^\s*{_ATOM}\s+between\s+{_ATOM}\s*-\s*{_NUMBER}\s+and\s+{_ATOM}\s*\+\s*{_NUMBER}\s*$", re.I)
_ABS = re.compile(rf"^\s*abs\(\s*{_ATOM}\s*-\s*{_ATOM}\s*\)\s*<=\s*{_NUMBER}\s*$", re.I)


def _width(text: str) -> Width:
    if text.lower().startswith("interval"):
        _, n, unit = text.replace("'", "").lower().split()
        return timedelta(**{unit.rstrip("s") + "s": float(n)})
    return int(text) if text.isdigit() else int(float(text)) if float(text).is_integer() and "." not in text else float(text)


def parse_band(text: str, left: str = "r", right: str = "s") -> BandSpec:
    """A BandSpec from ``s.B between r.A - 2 and r.A + 3``, its mirror with r and s exchanged, or ``abs(r.A - s.B) <= 2``; widths are numbers or intervals."""
    number = _width
    if m := _ABS.match(text):
        t1, a, t2, b, c = m.groups()
        cols = {t1: a, t2: b}
        if cols.keys() == {left, right}:
            return BandSpec.symmetric(cols[left], cols[right], number(c))
    if m := _BETWEEN.match(text):
        t, x, t1, y1, low, t2, y2, high = m.groups()
        if (t1, y1) == (t2, y2) and {t, t1} == {left, right}:
            if t == right:
                return BandSpec(y1, x, number(low), number(high))
            return BandSpec(x, y1, number(high), number(low))
    raise ValueError(f"not a band between {left} and {right}: {text!r}")


class Domain:
    """How keys are compared outside of the final predicate.

    Exact kinds become 64-bit integers in the same order.  Others become doubles, and the probed interval is widened by some units in the last
    place; the canonical predicate over the original columns decides in the end.
    """

    def __init__(self, a: T.DataType, b: T.DataType, spec: BandSpec):
        self.spec = spec
        integral = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
        times = (T.TimestampType, T.TimestampNTZType)
        is_time = isinstance(spec.c1, timedelta) and isinstance(spec.c2, timedelta)
        if isinstance(a, times) and type(a) is type(b) and is_time:
            self.kind = "ntz" if isinstance(a, T.TimestampNTZType) else "time"
        elif isinstance(a, T.DateType) and isinstance(b, T.DateType) and isinstance(spec.c1, int) and isinstance(spec.c2, int):
            self.kind = "date"
        elif isinstance(a, integral) and isinstance(b, integral) and isinstance(spec.c1, int) and isinstance(spec.c2, int):
            self.kind = "long"
        elif isinstance(a, T.NumericType) and isinstance(b, T.NumericType) and not is_time:
            self.kind = "double"
        else:
            raise TypeError(f"no band of {spec.c1!r}, {spec.c2!r} over {a.simpleString()} and {b.simpleString()}")
        self.sql = "double" if self.kind == "double" else "bigint"

    def key(self, c: Column) -> Column:
        if self.kind == "time":
            return F.unix_micros(c)
        if self.kind == "ntz":
            return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01").cast("timestamp_ntz"), c)
        return F.date_diff(c, F.lit("1970-01-01").cast("date")).cast("bigint") if self.kind == "date" else c.cast(self.sql)

    def width(self, c: Width):
        return int(c / timedelta(microseconds=1)) if isinstance(c, timedelta) else float(c) if self.kind == "double" else c

    def usable(self, c: Column) -> Column:
        return c.isNotNull() & ~F.isnan(c) if self.kind == "double" else c.isNotNull()

    def interval(self, key: Column) -> tuple[Column, Column]:
        """Left values that a right value's key can match."""
        c1, c2 = self.width(self.spec.c1), self.width(self.spec.c2)
        if self.kind != "double":
            low = F.coalesce(F.try_subtract(key, F.lit(c2).cast("bigint")), F.lit(LEAST if c2 > 0 else MOST))
            high = F.coalesce(F.try_add(key, F.lit(c1).cast("bigint")), F.lit(MOST if c1 > 0 else LEAST))
            return low, high
        slack = F.when(F.abs(key) < 1e300, (F.abs(key) + abs(c1) + abs(c2)) * F.lit(2.0**-50)).otherwise(0.0)
        return key - F.lit(c2) - slack, key + F.lit(c1) + slack

    def predicate(self, a: Column, b: Column) -> Column:
        if self.kind == "date":
            a, b = self.key(a), self.key(b)
        return self.spec.predicate(a, b)
