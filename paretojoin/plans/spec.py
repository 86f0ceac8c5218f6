"""What is asked: two tables, key pairs and preferences; and a small text form of it."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class Pref:
    """A preference on a column: MAX (default) or MIN, or MAX of any increasing function of it."""

    col: str
    how: str = "MAX"
    fn: Callable[[Column], Column] | None = None

    def code(self, kind: T.DataType, prefix: str = "") -> Column:
        """A double that orders as the preference does; null where the row cannot be compared."""
        c = F.col(prefix + self.col)
        if self.fn is not None:
            c = self.fn(c).cast("double")
        elif isinstance(kind, T.TimestampType | T.TimestampNTZType):
            c = F.unix_micros(c.cast("timestamp")).cast("double")
        elif isinstance(kind, T.DateType):
            c = F.unix_date(c).cast("double")
        elif isinstance(kind, T.DayTimeIntervalType):
            c = F.extract(F.lit("SECOND"), c).cast("double") + 60.0 * F.extract(F.lit("MINUTE"), c) + 3600.0 * F.extract(F.lit("HOUR"), c) + 86400.0 * F.extract(F.lit("DAY"), c)
        elif isinstance(kind, T.BooleanType | T.NumericType):
            c = c.cast("double")
        else:
            raise TypeError(f"{self.col} of type {kind.simpleString()} has no order here; give Pref a function, such as rank_of")
        c = F.when(~F.isnan(c), c)
        return -c if self.how == "MIN" else c


def rank_of(*values: str) -> Callable[[Column], Column]:
    """An order for strings: later values are better; others count as null."""
    table = F.create_map(*[F.lit(x) for i, v in enumerate(values) for x in (v, float(i))])
    return lambda c: F.element_at(table, c)


def dominates(q: list[Column], p: list[Column]) -> Column:
    """Whether q is at least as good in every attribute and better in one."""
    pairs = list(zip(q, p, strict=True))
    return reduce(lambda a, b: a & b, [x >= y for x, y in pairs]) & reduce(lambda a, b: a | b, [x > y for x, y in pairs])


@dataclass
class Spec:
    """A Pareto join. Columns of the two sides must not share names, but for keys given once by one name."""

    left: DataFrame
    right: DataFrame
    on: list[tuple[str, str]]
    left_prefs: list[Pref]
    right_prefs: list[Pref]
    nulls: str = "drop"
    scaling: str = "minmax"
    lossless: bool = False
    options: dict = field(default_factory=dict)

    def __post_init__(self) -> None:
        self.on = [(k, k) if isinstance(k, str) else tuple(k) for k in ([self.on] if isinstance(self.on, str) else self.on)]
        self.left_prefs = [p if isinstance(p, Pref) else Pref(*([p] if isinstance(p, str) else p)) for p in self.left_prefs]
        self.right_prefs = [p if isinstance(p, Pref) else Pref(*([p] if isinstance(p, str) else p)) for p in self.right_prefs]
        if not self.left_prefs and not self.right_prefs:
            raise ValueError("a Pareto join needs a preference")
        if not self.on:
            raise ValueError("a Pareto join needs a key")
        if self.nulls not in ("drop", "worst"):
            raise ValueError("nulls is drop or worst")
        for df, cols in ((self.left, [k for k, _ in self.on] + [p.col for p in self.left_prefs]), (self.right, [k for _, k in self.on] + [p.col for p in self.right_prefs])):
            missing = [c for c in cols if c not in df.columns]
            if missing:
                raise ValueError(f"no column {', '.join(missing)}")
        for p in self.left_prefs + self.right_prefs:
            if p.how not in ("MAX", "MIN"):
                raise ValueError(f"{p.how} is neither MAX nor MIN")
        same = {a for a, b in self.on if a == b}
        clash = (set(self.left.columns) & set(self.right.columns)) - same
        if clash:
            raise ValueError(f"both sides have {', '.join(sorted(clash))}; rename one")

    @property
    def columns(self) -> list[str]:
        return self.left.columns + [c for c in self.right.columns if c not in self.left.columns]

    @property
    def spark(self) -> SparkSession:
        return self.left.sparkSession

    def joined(self, left: DataFrame | None = None, right: DataFrame | None = None, hint: str | None = None) -> DataFrame:
        """The equi-join, each shared key once."""
        left, right = self.left if left is None else left, self.right if right is None else right
        same = [a for a, b in self.on if a == b]
        renamed = right.withColumnsRenamed({b: f"_key_{b}" for b in same})
        cond = reduce(lambda a, b: a & b, [left[a] == renamed[f"_key_{b}" if a == b else b] for a, b in self.on])
        return left.join(renamed.hint(hint) if hint else renamed, cond).drop(*[f"_key_{b}" for b in same])


TOKEN = re.compile(r"\s*(?:([A-Za-z_][A-Za-z_0-9]*)|([.,()]))")


def parse_query(text: str, tables: dict[str, DataFrame]) -> Spec:
    """Reads: PARETO JOIN part p BY p_partkey, lineitem l BY l_partkey PREFER p.p_size MAX, l.l_quantity MIN.

    Several keys stand in parentheses and pair up by position; a table may go without a short name; MAX is the default.
    """
    found, at = [], 0
    while text[at:].strip():
        m = TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:].strip()[:20]!r}")
        found.append(m[1] or m[2])
        at = m.end()
    words = iter([*found, ""])
    now = [next(words)]

    def take(*wanted: str) -> str:
        got = now[0]
        if wanted and got.upper() not in wanted or not got:
            raise ValueError(f"expected {' or '.join(wanted) or 'a name'}, found {got or 'the end'}")
        now[0] = next(words, "")
        return got

    def name() -> str:
        if not re.match(r"[A-Za-z_]", now[0] or "."):
            raise ValueError(f"expected a name, found {now[0] or 'the end'}")
        return take()

    def source() -> tuple[str, str, list[str]]:
        table = name()
        alias = name() if now[0].upper() != "BY" else table
        take("BY")
        if now[0] != "(":
            return table, alias, [name()]
        take("(")
        keys = [name()]
        while now[0] == ",":
            take(",")
            keys.append(name())
        take(")")
        return table, alias, keys

    take("PARETO")
    take("JOIN")
    sides = [source()]
    take(",")
    sides.append(source())
    take("PREFER")
    prefs: dict[str, list[Pref]] = {sides[0][1]: [], sides[1][1]: []}
    while True:
        side = name()
        take(".")
        if side not in prefs:
            raise ValueError(f"no table {side}")
        col = name()
        prefs[side].append(Pref(col, take("MAX", "MIN").upper() if now[0].upper() in ("MAX", "MIN") else "MAX"))
        if now[0] != ",":
            break
        take(",")
    if now[0]:
        raise ValueError(f"expected the end, found {now[0]}")
    for t, _, _ in sides:
        if t not in tables:
            raise ValueError(f"no table {t}")
    if len(sides[0][2]) != len(sides[1][2]):
        raise ValueError("the two sides have different numbers of keys")
    return Spec(tables[sides[0][0]], tables[sides[1][0]], list(zip(sides[0][2], sides[1][2], strict=True)), prefs[sides[0][1]], prefs[sides[1][1]])
