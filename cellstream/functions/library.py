"""Scalar sheet functions, each as plain Python and as a Spark column.

Values are numbers, text, booleans and errors; absent is ``None`` in Python and null in
Spark.  Functions are total: wrong arguments give error values, and an error among the
arguments is handed on, the first one first.  Absent counts as 0 for numbers and as
empty text for text.
"""

from __future__ import annotations

import calendar
import datetime
import math
from collections.abc import Callable
from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import Column
from pyspark.sql import functions as F

from .formula import SheetError

DIV0, VALUE, REF, NUM, NA = "#DIV/0!", "#VALUE!", "#REF!", "#NUM!", "#N/A"


@dataclass(frozen=True)
class Err:
    """An error value."""

    code: str


@dataclass
class Val:
    """A column with its static kind (num, str, bool, any) and its error column, if it can fail."""

    v: Column
    kind: str
    err: Column | None = None

    def clean(self) -> Column:
        return self.v if self.err is None else F.when(self.err.isNull(), self.v)


def first_error(*vals: Val) -> Column | None:
    own = [x.err for x in vals if x.err is not None]
    return F.coalesce(*own) if own else None


def _either(a: Column | None, b: Column | None) -> Column | None:
    return b if a is None else a if b is None else F.coalesce(a, b)


def as_number(x: Val) -> Val:
    if x.kind == "num":
        return Val(F.coalesce(x.v, F.lit(0)), "num", x.err)
    if x.kind == "bool":
        return Val(F.coalesce(x.v.cast("int"), F.lit(0)), "num", x.err)
    number = x.v.try_cast("double")
    bad = F.when(x.v.isNotNull() & number.isNull(), F.lit(VALUE))
    return Val(F.coalesce(number, F.lit(0.0)), "num", _either(x.err, bad))


def as_text(x: Val) -> Val:
    if x.kind == "str":
        return Val(F.coalesce(x.v, F.lit("")), "str", x.err)
    if x.kind == "bool":
        return Val(F.coalesce(F.upper(x.v.cast("string")), F.lit("")), "str", x.err)
    whole = x.v.cast("double")
    text = F.when(whole == F.floor(whole), F.floor(whole).cast("string")).otherwise(whole.cast("string"))
    return Val(F.coalesce(text, F.lit("")), "str", x.err)


def as_bool(x: Val) -> Val:
    if x.kind == "bool":
        return Val(F.coalesce(x.v, F.lit(False)), "bool", x.err)
    if x.kind == "num":
        return Val(F.coalesce(x.v != 0, F.lit(False)), "bool", x.err)
    up = F.upper(x.v)
    bad = F.when(x.v.isNotNull() & ~up.isin("TRUE", "FALSE"), F.lit(VALUE))
    return Val(F.coalesce(up == "TRUE", F.lit(False)), "bool", _either(x.err, bad))


def number(x: object) -> object:
    """Python twin of ``as_number``."""
    if isinstance(x, Err):
        return x
    if x is None:
        return 0
    if isinstance(x, bool):
        return int(x)
    if isinstance(x, str):
        try:
            return float(x)
        except ValueError:
            return Err(VALUE)
    return x


def text(x: object) -> object:
    if isinstance(x, Err):
        return x
    if x is None:
        return ""
    if isinstance(x, bool):
        return str(x).upper()
    if isinstance(x, (int, float, Decimal)) and x == math.floor(x):
        return str(math.floor(x))
    return x if isinstance(x, str) else str(float(x))


def boolean(x: object) -> object:
    if isinstance(x, Err) or isinstance(x, bool):
        return x
    if x is None:
        return False
    if isinstance(x, str):
        return x.upper() == "TRUE" if x.upper() in ("TRUE", "FALSE") else Err(VALUE)
    return x != 0


@dataclass(frozen=True)
class Function:
    name: str
    least: int
    most: int | None
    python: Callable
    spark: Callable
    lazy: bool = False


REGISTRY: dict[str, Function] = {}
#: Names that would make a sheet depend on more than its inputs.
IMPURE = {"RAND", "RANDBETWEEN", "NOW", "TODAY", "OFFSET", "INDIRECT"}


def register_function(name: str, python: Callable, spark: Callable, least: int = 0, most: int | None = None, lazy: bool = False) -> None:
    """Adds a pure function; ``spark`` maps ``Val`` arguments to a ``Val``."""
    if name.upper() in IMPURE:
        raise SheetError(f"{name} is not deterministic")
    REGISTRY[name.upper()] = Function(name.upper(), least, most, python, spark, lazy)


def _numeric(name: str, python: Callable, column: Callable, n: int | None, check: Callable | None = None, fails: str = NUM) -> None:
    """A function of numbers; ``check`` tells for which arguments it fails."""

    def run(*args):
        values = [number(a) for a in args]
        for v in values:
            if isinstance(v, Err):
                return v
        if any(isinstance(v, float) for v in values):
            values = [float(v) if isinstance(v, Decimal) else v for v in values]
        try:
            return python(*values)
        except (ZeroDivisionError, ArithmeticError, ValueError):
            return Err(fails)

    def build(*args: Val) -> Val:
        nums = [as_number(a) for a in args]
        values = [x.v for x in nums]
        err = first_error(*nums)
        if check is not None:
            bad = check(*values)
            err = _either(err, F.when(bad, F.lit(fails)))
            return Val(F.when(~bad, column(*values)), "num", err)
        return Val(column(*values), "num", err)

    register_function(name, run, build, n or 1, n)


def _fdiv(a, b):
    return float(a) / float(b)


def _fold_columns(f: Callable) -> Callable:
    def run(*cols: Column) -> Column:
        out = cols[0]
        for c in cols[1:]:
            out = f(out, c)
        return out

    return run


_numeric("+", lambda a, b: a + b, lambda a, b: a + b, 2)
_numeric("-", lambda a, b: a - b, lambda a, b: a - b, 2)
_numeric("*", lambda a, b: a * b, lambda a, b: a * b, 2)
_numeric("/", _fdiv, lambda a, b: a.cast("double") / b.cast("double"), 2, lambda a, b: b == 0, DIV0)
_numeric("^", lambda a, b: float(a) ** float(b), lambda a, b: F.pow(a.cast("double"), b.cast("double")), 2)
_numeric("NEG", lambda a: -a, lambda a: -a, 1)
_numeric("ABS", abs, F.abs, 1)
_numeric("SQRT", lambda a: math.sqrt(a), lambda a: F.sqrt(a.cast("double")), 1, lambda a: a < 0)
_numeric("EXP", lambda a: math.exp(a), lambda a: F.exp(a.cast("double")), 1)
_numeric("LN", lambda a: math.log(a), lambda a: F.log(a.cast("double")), 1, lambda a: a <= 0)
_numeric("LOG", lambda a: math.log10(a), lambda a: F.log10(a.cast("double")), 1, lambda a: a <= 0)
_numeric("POWER", lambda a, b: float(a) ** float(b), lambda a, b: F.pow(a.cast("double"), b.cast("double")), 2)
_numeric("MOD", lambda a, b: a - b * math.floor(a / b), lambda a, b: a - b * F.floor(a / b), 2, lambda a, b: b == 0, DIV0)
_numeric("INT", lambda a: math.floor(a), F.floor, 1)
_numeric("SIGN", lambda a: (a > 0) - (a < 0), lambda a: F.signum(a).cast("int"), 1)
_numeric("SIN", lambda a: math.sin(a), lambda a: F.sin(a.cast("double")), 1)
_numeric("COS", lambda a: math.cos(a), lambda a: F.cos(a.cast("double")), 1)
_numeric("TAN", lambda a: math.tan(a), lambda a: F.tan(a.cast("double")), 1)
_numeric("ATAN2", lambda x, y: math.atan2(y, x), lambda x, y: F.atan2(y.cast("double"), x.cast("double")), 2)
_numeric("ROUND", lambda a, n: math.copysign(math.floor(abs(a) * 10**n + 0.5) / 10**n, a), lambda a, n: F.signum(a.cast("double")) * F.floor(F.abs(a.cast("double")) * F.pow(F.lit(10.0), n) + 0.5) / F.pow(F.lit(10.0), n), 2)
_numeric("ROUNDUP", lambda a, n: math.copysign(math.ceil(abs(a) * 10**n) / 10**n, a), lambda a, n: F.signum(a.cast("double")) * F.ceil(F.abs(a.cast("double")) * F.pow(F.lit(10.0), n)) / F.pow(F.lit(10.0), n), 2)
_numeric("ROUNDDOWN", lambda a, n: math.copysign(math.floor(abs(a) * 10**n) / 10**n, a), lambda a, n: F.signum(a.cast("double")) * F.floor(F.abs(a.cast("double")) * F.pow(F.lit(10.0), n)) / F.pow(F.lit(10.0), n), 2)

# Moments are microseconds since 1970 in UTC, like the times of tuples; the session's zone plays no part.
_DAY_US = 86_400_000_000


def _moment(us) -> datetime.datetime:
    return datetime.datetime(1970, 1, 1) + datetime.timedelta(microseconds=int(us))


def _micros(at: datetime.datetime) -> int:
    return (at - datetime.datetime(1970, 1, 1)) // datetime.timedelta(microseconds=1)


def _in_day(us: Column) -> Column:
    return F.pmod(us.cast("long"), F.lit(_DAY_US))


def _day_of(us: Column) -> Column:
    return F.date_add(F.lit("1970-01-01").cast("date"), ((us.cast("long") - _in_day(us)) / _DAY_US).cast("int"))


def _no_moment(us: Column) -> Column:
    """Before year 1 or after year 9999."""
    return (us < _micros(datetime.datetime.min)) | (us > _micros(datetime.datetime.max))


def _part(name: str, python: Callable, column: Callable) -> None:
    _numeric(name, lambda a: python(_moment(a)), lambda a: column(a).cast("int"), 1, _no_moment)


def _date_python(y, m, d) -> int:
    """Months and days beyond their ends run on into the next; years 300 to 9000 and 100,000 days either way."""
    months = int(y) * 12 + int(m) - 1
    if not 300 <= months // 12 <= 9000 or abs(int(d)) > 100_000:
        raise ValueError(months)
    return _micros(datetime.datetime(months // 12, months % 12 + 1, 1) + datetime.timedelta(days=int(d) - 1))


def _date_spark(y: Column, m: Column, d: Column) -> Column:
    months = y.cast("long") * 12 + m.cast("long") - 1
    first = F.make_date(F.floor(months / 12).cast("int"), (F.pmod(months, F.lit(12)) + 1).cast("int"), F.lit(1))
    return F.unix_date(F.date_add(first, (d.cast("long") - 1).cast("int"))).cast("long") * _DAY_US


def _no_date(y: Column, m: Column, d: Column) -> Column:
    months = y.cast("long") * 12 + m.cast("long") - 1
    return (months < 3600) | (months >= 9001 * 12) | (F.abs(d.cast("long")) > 100_000)


def _edate_python(a, n) -> int:
    at = _moment(a)
    months = at.year * 12 + at.month - 1 + int(n)
    year, month = months // 12, months % 12 + 1
    return _micros(at.replace(year=year, month=month, day=min(at.day, calendar.monthrange(year, month)[1]) if 1 <= year <= 9999 else 0))


def _months(us: Column) -> Column:
    return F.year(_day_of(us)).cast("long") * 12 + F.month(_day_of(us)) - 1


def _no_edate(a: Column, n: Column) -> Column:
    """The moment, or the month it is moved to, lies outside years 1 to 9999."""
    return _no_moment(a) | F.when(~_no_moment(a), (_months(a) + n.cast("long") < 12) | (_months(a) + n.cast("long") >= 120_000))


_part("YEAR", lambda at: at.year, lambda a: F.year(_day_of(a)))
_part("MONTH", lambda at: at.month, lambda a: F.month(_day_of(a)))
_part("DAY", lambda at: at.day, lambda a: F.day(_day_of(a)))
_part("WEEKDAY", lambda at: at.isoweekday() % 7 + 1, lambda a: F.dayofweek(_day_of(a)))
_part("HOUR", lambda at: at.hour, lambda a: F.floor(_in_day(a) / 3_600_000_000))
_part("MINUTE", lambda at: at.minute, lambda a: F.floor(F.pmod(_in_day(a), F.lit(3_600_000_000)) / 60_000_000))
_part("SECOND", lambda at: at.second, lambda a: F.floor(F.pmod(_in_day(a), F.lit(60_000_000)) / 1_000_000))
_numeric("DATE", _date_python, _date_spark, 3, _no_date)
_numeric("EDATE", _edate_python, lambda a, n: F.unix_date(F.add_months(_day_of(a), n.cast("int"))).cast("long") * _DAY_US + _in_day(a), 2, _no_edate)


def _datedif_python(a, b, unit):
    """Whole days (D), months (M) or years (Y) between the dates of two moments, the later one second."""
    for x in (first := number(a), last := number(b), unit):
        if isinstance(x, Err):
            return x
    try:
        start, end = _moment(first).date(), _moment(last).date()
    except ArithmeticError:
        return Err(NUM)
    if end < start:
        return Err(NUM)
    months = (end.year - start.year) * 12 + end.month - start.month - (end.day < start.day)
    return {"D": (end - start).days, "M": months, "Y": months // 12}.get(text(unit).upper(), Err(NUM))


def _datedif_spark(a: Val, b: Val, unit: Val) -> Val:
    nums = as_number(a), as_number(b)
    first, last = (x.v for x in nums)
    unit = as_text(unit)
    start, end, asked = _day_of(first), _day_of(last), F.upper(unit.v)
    bad = _no_moment(first) | _no_moment(last) | (first - _in_day(first) > last - _in_day(last)) | ~asked.isin("D", "M", "Y")
    months = _months(last) - _months(first) - F.when(F.day(end) < F.day(start), 1).otherwise(0)
    out = F.when(asked == "D", F.datediff(end, start).cast("long")).when(asked == "M", months).otherwise(F.floor(months / 12))
    return Val(F.when(~bad, out), "num", _either(first_error(*nums, unit), F.when(bad, F.lit(NUM))))


register_function("DATEDIF", _datedif_python, _datedif_spark, 3, 3)
register_function("PI", lambda: math.pi, lambda: Val(F.lit(math.pi), "num"), 0, 0)


def _ranged(name: str, python: Callable, column: Callable) -> None:
    """Aggregate over scalars and ranges; absent cells, text and booleans do not count."""

    def run(*args):
        for a in args:
            if isinstance(a, Err):
                return a
        return python([a for a in args if isinstance(a, (int, float, Decimal)) and not isinstance(a, bool)])

    def build(*args: Val) -> Val:
        nums = [a.clean() for a in args if a.kind == "num"]
        out, own = column(nums)
        return Val(out, "num", _either(first_error(*args), own))

    register_function(name, run, build, 1, None)


def _plus(nums: list[Column]) -> Column:
    return _fold_columns(lambda a, b: a + b)(F.lit(0), *[F.coalesce(n, F.lit(0)) for n in nums])


def _present(nums: list[Column]) -> Column:
    return _fold_columns(lambda a, b: a + b)(F.lit(0), *[n.isNotNull().cast("int") for n in nums])


def _product(nums: list[Column]) -> Column:
    return _fold_columns(lambda a, b: a * b)(F.lit(1), *[F.coalesce(n, F.lit(1)) for n in nums])


_ranged("SUM", lambda v: sum(v), lambda n: (_plus(n), None))
_ranged("COUNT", len, lambda n: (_present(n), None))
_ranged("AVERAGE", lambda v: float(sum(v)) / len(v) if v else Err(DIV0), lambda n: (F.when(_present(n) > 0, _plus(n).cast("double") / _present(n)), F.when(_present(n) == 0, F.lit(DIV0))))
_ranged("MIN", lambda v: min(v, default=0), lambda n: (F.coalesce(F.least(*n) if len(n) > 1 else n[0] if n else F.lit(0), F.lit(0)), None))
_ranged("MAX", lambda v: max(v, default=0), lambda n: (F.coalesce(F.greatest(*n) if len(n) > 1 else n[0] if n else F.lit(0), F.lit(0)), None))
_ranged("PRODUCT", lambda v: math.prod(v), lambda n: (_product(n), None))
register_function("COUNTA", lambda *a: sum(x is not None for x in a), lambda *a: Val(_present([F.coalesce(x.v.cast("string"), x.err) if x.err is not None else x.v for x in a]), "num"), 1, None)


def _compare(op: str, python: Callable, column: Callable) -> None:
    rank = {"num": 0, "str": 1, "bool": 2}

    def run(a, b):
        for x in (a, b):
            if isinstance(x, Err):
                return x
        if a is None:
            a = b if b is None else type(b)()
        if b is None:
            b = type(a)() if a is not None else None
        if a is None:
            a = b = 0
        kinds = [2 if isinstance(x, bool) else 1 if isinstance(x, str) else 0 for x in (a, b)]
        if kinds[0] != kinds[1]:
            return python(*kinds)
        if kinds[0] == 1:
            a, b = a.lower(), b.lower()
        elif isinstance(a, float) or isinstance(b, float):
            a, b = float(a), float(b)
        return python(a, b)

    def build(a: Val, b: Val) -> Val:
        err = first_error(a, b)
        if a.kind != b.kind:
            both = F.lit(rank[a.kind]), F.lit(rank[b.kind])
            out = F.when(a.v.isNotNull() & b.v.isNotNull(), column(*both))
            blank = {"num": F.lit(0), "str": F.lit(""), "bool": F.lit(False)}
            out = out.when(a.v.isNull(), column(blank[b.kind], F.coalesce(b.v, blank[b.kind]))).otherwise(column(a.v, blank[a.kind]))
            return Val(out, "bool", err)
        if a.kind == "str":
            return Val(column(F.lower(as_text(a).v), F.lower(as_text(b).v)), "bool", err)
        fill = F.lit(False) if a.kind == "bool" else F.lit(0)
        return Val(column(F.coalesce(a.v, fill), F.coalesce(b.v, fill)), "bool", err)

    register_function(op, run, build, 2, 2)


for _op, _f in (("=", lambda a, b: a == b), ("<>", lambda a, b: a != b), ("<", lambda a, b: a < b), ("<=", lambda a, b: a <= b), (">", lambda a, b: a > b), (">=", lambda a, b: a >= b)):
    _compare(_op, _f, _f)


def _common(vals: list[Val]) -> list[Val]:
    """The same static kind for all branches; mixed ones become text."""
    kinds = {v.kind for v in vals}
    return vals if len(kinds) == 1 else [Val(as_text(v).v, "str", v.err) for v in vals]


def _if_python(test, yes, no=lambda: False):
    t = boolean(test())
    return t if isinstance(t, Err) else (yes() if t else no())


def _if_spark(test: Val, yes: Val, no: Val | None = None) -> Val:
    t = as_bool(test)
    a, b = _common([yes, no or Val(F.lit(False), "bool")])
    branch = None
    if a.err is not None or b.err is not None:
        branch = F.when(t.v, a.err if a.err is not None else F.lit(None)).otherwise(b.err if b.err is not None else F.lit(None))
    return Val(F.when(t.v, a.v).otherwise(b.v), a.kind, _either(t.err, branch))


register_function("IF", _if_python, _if_spark, 2, 3, lazy=True)


def _iferror_python(value, other):
    v = value()
    return other() if isinstance(v, Err) else v


def _iferror_spark(value: Val, other: Val) -> Val:
    if value.err is None:
        return value
    a, b = _common([value, other])
    return Val(F.when(value.err.isNull(), a.v).otherwise(b.v), a.kind, None if b.err is None else F.when(value.err.isNotNull(), b.err))


register_function("IFERROR", _iferror_python, _iferror_spark, 2, 2, lazy=True)
register_function("ISERROR", lambda a: isinstance(a, Err), lambda a: Val(F.lit(False) if a.err is None else a.err.isNotNull(), "bool"), 1, 1)
register_function("ISBLANK", lambda a: a is None, lambda a: Val(a.v.isNull() & (F.lit(True) if a.err is None else a.err.isNull()), "bool"), 1, 1)
register_function("ISNUMBER", lambda a: isinstance(a, (int, float, Decimal)) and not isinstance(a, bool), lambda a: Val(F.lit(a.kind == "num") & a.clean().isNotNull(), "bool"), 1, 1)
register_function("ERROR", lambda a: Err(a), lambda a: Val(F.lit(None).cast("double"), "num", a.v), 1, 1)
register_function("NA", lambda: Err(NA), lambda: Val(F.lit(None).cast("double"), "num", F.lit(NA)), 0, 0)


def _logic(name: str, python: Callable, column: Callable) -> None:
    def run(*args):
        values = [boolean(a) for a in args]
        return next((v for v in values if isinstance(v, Err)), None) or python(values)

    def build(*args: Val) -> Val:
        values = [as_bool(a) for a in args]
        return Val(_fold_columns(column)(*[v.v for v in values]), "bool", first_error(*values))

    register_function(name, run, build, 1, None)


_logic("AND", all, lambda a, b: a & b)
_logic("OR", any, lambda a, b: a | b)
_logic("XOR", lambda v: sum(v) % 2 == 1, lambda a, b: a != b)
_logic("NOT", lambda v: not v[0], lambda a, b: a)
REGISTRY["NOT"] = Function("NOT", 1, 1, REGISTRY["NOT"].python, lambda a: Val(~as_bool(a).v, "bool", as_bool(a).err))


def _textual(name: str, python: Callable, column: Callable, kinds: str, out: str, optional: int = 0) -> None:
    """A function of text and numbers, in the order that ``kinds`` (t and n) says."""
    to_py, to_col = {"t": text, "n": number}, {"t": as_text, "n": as_number}

    def run(*args):
        values = [to_py[k](a) for k, a in zip(kinds, args, strict=False)]
        return next((v for v in values if isinstance(v, Err)), None) or python(*values)

    def build(*args: Val) -> Val:
        values = [to_col[k](a) for k, a in zip(kinds, args, strict=False)]
        return Val(column(*[v.v for v in values]), out, first_error(*values))

    register_function(name, run, build, len(kinds) - optional, len(kinds))


_textual("LEN", len, F.length, "t", "num")
_textual("LEFT", lambda s, n: s[: int(n)], lambda s, n: F.substr(s, F.lit(1), n.cast("int")), "tn", "str")
_textual("RIGHT", lambda s, n: s[max(0, len(s) - int(n)) :], lambda s, n: F.right(s, n.cast("int")), "tn", "str")
_textual("MID", lambda s, i, n: s[int(i) - 1 : int(i) - 1 + int(n)], lambda s, i, n: F.substr(s, i.cast("int"), n.cast("int")), "tnn", "str")
_textual("UPPER", str.upper, F.upper, "t", "str")
_textual("LOWER", str.lower, F.lower, "t", "str")
_textual("TRIM", lambda s: " ".join(x for x in s.split(" ") if x), lambda s: F.trim(F.regexp_replace(s, " +", " ")), "t", "str")
_textual("SUBSTITUTE", lambda s, a, b: s.replace(a, b) if a else s, lambda s, a, b: F.replace(s, a, b), "ttt", "str")
_textual("REPT", lambda s, n: s * int(n), lambda s, n: F.repeat(s, n.cast("int")), "tn", "str")
_textual("EXACT", lambda a, b: a == b, lambda a, b: a == b, "tt", "bool")
_textual("&", lambda a, b: a + b, lambda a, b: F.concat(a, b), "tt", "str")
register_function("VALUE", number, as_number, 1, 1)
register_function("TEXT", lambda a, f="": text(a), lambda a, f=None: as_text(a), 1, 2)
register_function("CONCAT", lambda *a: next((x for x in a if isinstance(x, Err)), None) or "".join(map(text, a)), lambda *a: Val(F.concat(*[as_text(x).v for x in a]), "str", first_error(*a)), 1, None)


def _find_python(a, b, start=1):
    a, b, start = text(a), text(b), number(start)
    for x in (a, b, start):
        if isinstance(x, Err):
            return x
    at = b.find(a, int(start) - 1)
    return at + 1 if at >= 0 else Err(VALUE)


def _find_spark(a: Val, b: Val, start: Val | None = None) -> Val:
    x, y = as_text(a), as_text(b)
    at = F.position(x.v, y.v, (start.v if start else F.lit(1)).cast("int"))
    return Val(F.when(at > 0, at), "num", _either(first_error(x, y), F.when(at == 0, F.lit(VALUE))))


register_function("FIND", _find_python, _find_spark, 2, 3)


def _choose_python(i, *options):
    n = number(i())
    if isinstance(n, Err):
        return n
    return options[int(n) - 1]() if 1 <= n < len(options) + 1 else Err(VALUE)


def _choose_spark(i: Val, *options: Val) -> Val:
    n, same = as_number(i), _common(list(options))
    place = F.floor(n.v).cast("int")
    out, err = F.lit(None), F.lit(None).cast("string")
    for k in range(len(same), 0, -1):
        out = F.when(place == k, same[k - 1].v).otherwise(out)
        err = F.when(place == k, same[k - 1].err if same[k - 1].err is not None else F.lit(None).cast("string")).otherwise(err)
    outside = F.when((place < 1) | (place > len(same)), F.lit(VALUE))
    return Val(out, same[0].kind, _either(n.err, F.coalesce(outside, err)))


register_function("CHOOSE", _choose_python, _choose_spark, 2, None, lazy=True)


def _match_exact_python(v, *items):
    for x in (v, *items):
        if isinstance(x, Err):
            return x
    for k, x in enumerate(items):
        if x is not None and REGISTRY["="].python(v, x):
            return k + 1
    return Err(NA)


def _match_exact_spark(v: Val, *items: Val) -> Val:
    out = F.lit(None).cast("int")
    for k in range(len(items), 0, -1):
        out = F.when(items[k - 1].v.isNotNull() & REGISTRY["="].spark(v, items[k - 1]).v, F.lit(k)).otherwise(out)
    return Val(out, "num", _either(first_error(v, *items), F.when(out.isNull(), F.lit(NA))))


register_function("MATCH.RANGE", _match_exact_python, _match_exact_spark, 2, None)
register_function("INDEX.RANGE", lambda i, *items: _choose_python(lambda: i, *[lambda x=x: x for x in items]) if not isinstance(number(i), Err) and 1 <= number(i) < len(items) + 1 else (number(i) if isinstance(number(i), Err) else Err(REF)), lambda i, *items: (lambda out: Val(out.v, out.kind, F.when(out.err == VALUE, F.lit(REF)).otherwise(out.err)))(_choose_spark(i, *items)), 2, None)


def _lookup_python(v, *flat):
    """Approximate vertical lookup: the last row whose first cell is not above the value; rows are (key, result) pairs."""
    v = number(v)
    if isinstance(v, Err):
        return v
    found = Err(NA)
    for k in range(0, len(flat), 2):
        if number(flat[k]) <= v:
            found = flat[k + 1]
    return found


def _lookup_spark(v: Val, *flat: Val) -> Val:
    n = as_number(v)
    out = F.lit(None).cast("double")
    for k in range(0, len(flat), 2):
        out = F.when(n.v >= as_number(flat[k]).v, as_number(flat[k + 1]).v.cast("double")).otherwise(out)
    return Val(out, "num", _either(n.err, F.when(out.isNull(), F.lit(NA))))


register_function("LOOKUP.PAIRS", _lookup_python, _lookup_spark, 3, None)
