"""What is known of a result: ranges, distinct values, alphabets, pairs of columns, dependencies, and order.

Facts come from the optimised plan of a query (predicates, keys, order), from one aggregate over the data, or from a
sample; facts from a sample are estimates, and plans built on them carry patches.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planpress.operators.methods import text_of
from planpress.plans.execute import kind_of

#: Distinct values up to which a column's dictionary is collected.
DICTIONARY = 4096


@dataclass(frozen=True)
class ColumnFacts:
    """One column; numbers are in block units (days, unscaled decimals)."""

    name: str
    kind: str
    low: int | None = None
    high: int | None = None
    distinct: int | None = None
    values: tuple | None = None
    avg_bytes: float = 8.0
    max_chars: int | None = None
    alphabet: str | None = None
    prefix: str | None = None
    digits: int | None = None
    frequencies: tuple[tuple[int, int], ...] | None = None
    runs: int | None = None


@dataclass(frozen=True)
class PairFact:
    """high - low lies in [0, months] calendar months: column against ref."""

    column: str
    ref: str
    months: int


@dataclass(frozen=True)
class FD:
    lhs: str
    rhs: tuple[str, ...]
    origin: str = "declared"


@dataclass(frozen=True)
class Facts:
    rows: int
    columns: dict[str, ColumnFacts]
    pairs: tuple[PairFact, ...] = ()
    fds: tuple[FD, ...] = ()
    order: tuple[str, ...] = ()
    exact: bool = True
    sizes: dict = field(default_factory=dict)

    def of(self, column: str) -> ColumnFacts:
        return self.columns[column]


# --- from data -------------------------------------------------------------------------------------------------------


def _number(value, kind: str) -> int | None:
    if value is None:
        return None
    if kind == "date":
        import datetime

        return (value - datetime.date(1970, 1, 1)).days
    if kind.startswith("decimal"):
        return int(value.scaleb(int(kind[8:-1])))
    return int(value)


def _stat_columns(df: DataFrame) -> list:
    out = [F.count(F.lit(1)).alias("rows")]
    for f in df.schema.fields:
        c, kind = f.name, kind_of(f.dataType)
        text = F.col(c).cast("string")
        if kind == "binary":
            out.append(F.lit(None).cast("long").alias(f"{c}|distinct"))
            out.append(F.avg(F.octet_length(F.to_json(F.struct(c)))).alias(f"{c}|avg"))
            continue
        out.append(F.approx_count_distinct(c, 0.02).alias(f"{c}|distinct"))
        out.append(F.avg(F.octet_length(text)).alias(f"{c}|avg"))
        out.append(F.max(F.length(text)).alias(f"{c}|chars"))
        if kind == "string":
            digits = F.regexp_extract(c, "([0-9]+)$", 1)
            head = F.when(digits != "", F.substring(F.col(c), F.lit(1), F.length(c) - F.length(digits)))
            out += [
                F.min(F.coalesce(head, F.lit(""))).alias(f"{c}|head_low"),
                F.max(F.coalesce(head, F.lit("ÿ"))).alias(f"{c}|head_high"),
                F.min(F.length(digits)).alias(f"{c}|digits"),
                F.max(F.when(digits.startswith("0"), F.length(digits))).alias(f"{c}|padded"),
                F.max(F.when((digits != "") & (F.length(digits) < 18), digits.cast("decimal(38,0)"))).alias(f"{c}|top"),
                F.bool_and(F.col(c).rlike("^[0-9-]*$")).alias(f"{c}|narrow"),
            ]
        else:
            low = F.col(c)
            low = F.unix_micros(low.cast("timestamp")) if kind == "timestamp" else low
            low = low.cast("int") if f.dataType.typeName() == "boolean" else low
            out += [F.min(low).alias(f"{c}|low"), F.max(low).alias(f"{c}|high")]
    return out


def facts_from_data(
    df: DataFrame,
    order: tuple[str, ...] = (),
    fds: tuple[FD, ...] = (),
    pairs: tuple[PairFact, ...] = (),
    fraction: float | None = None,
    seed: int = 7,
) -> Facts:
    """One aggregate over all rows, or over a sample: then facts are estimates. Dictionaries of few values follow."""
    seen = df.sample(fraction, seed) if fraction else df
    row = seen.agg(*_stat_columns(df)).first().asDict()
    columns = {}
    for f in df.schema.fields:
        c, kind = f.name, kind_of(f.dataType)
        got = lambda key, c=c: row.get(f"{c}|{key}")
        facts = ColumnFacts(c, kind, distinct=got("distinct"), avg_bytes=float(got("avg") or 0), max_chars=got("chars"))
        if kind == "string":
            if got("narrow"):
                facts = replace(facts, alphabet="0123456789-")
            if got("head_low") is not None and got("head_low") == got("head_high") and got("top") is not None:
                facts = replace(facts, prefix=got("head_low"), digits=got("digits") if got("padded") else 0, high=int(got("top")), low=0)
        elif kind not in ("binary", "double"):
            facts = replace(facts, low=_number(got("low"), kind), high=_number(got("high"), kind))
            if kind.startswith("decimal"):
                facts = replace(facts, alphabet="0123456789.-")
        columns[c] = facts
    small = [c for c, x in columns.items() if x.distinct is not None and x.distinct <= DICTIONARY and x.kind not in ("binary", "double", "timestamp")]
    values = distinct_values(seen, small)
    for c, found in values.items():
        columns[c] = replace(columns[c], values=found, distinct=len(found))
    rows = row["rows"] if not fraction else int(row["rows"] / fraction)
    return Facts(rows, columns, pairs, fds, order, exact=fraction is None)


def distinct_values(df: DataFrame, columns: list[str]) -> dict[str, tuple]:
    """Sorted values of columns that are known to have few, in one pass; DICTIONARY of each come to the driver at most."""
    if not columns:
        return {}
    row = df.agg(*[F.collect_set(c).alias(c) for c in columns]).first()
    out = {}
    for c in columns:
        kind = kind_of(df.schema[c].dataType)
        if len(row[c]) <= DICTIONARY:
            out[c] = tuple(sorted(row[c] if kind == "string" else (_number(x, kind) for x in row[c])))
    return out


def char_distribution(df: DataFrame, column: str, fraction: float | None = None) -> dict[int, int]:
    """Counts of each byte of a column's texts: 256 rows at most."""
    seen = df.sample(fraction, 7) if fraction else df
    codes = F.split(F.hex(F.encode(F.col(column).cast("string"), "UTF-8")), "(?<=\\G..)")
    rows = seen.select(F.explode(codes).alias("h")).where("h <> ''").groupBy("h").count().collect()
    return {int(r["h"], 16): r["count"] for r in rows}


def with_frequencies(facts: Facts, df: DataFrame, columns: list[str], fraction: float | None = None) -> Facts:
    known = dict(facts.columns)
    for c in columns:
        known[c] = replace(known[c], frequencies=tuple(sorted(char_distribution(df, c, fraction).items())))
    return replace(facts, columns=known)


def run_counts(df: DataFrame, keys: list[str]) -> dict[str, int]:
    """Runs of each prefix of the sort keys: in sorted rows, its distinct combinations."""
    row = df.agg(*[F.count_distinct(*[F.coalesce(F.col(k).cast("string"), F.lit("\u0000")) for k in keys[: n + 1]]).alias(f"r{n}") for n in range(len(keys))]).first()
    return {k: row[n] for n, k in enumerate(keys)}


def histogram(df: DataFrame, column: str, low: int, high: int, bins: int = 64) -> list[int]:
    """Rows in each of equally wide stretches from low to high, one aggregate; values outside are left out."""
    width = max(1, -(-(high - low + 1) // bins))
    place = F.floor((F.col(column).cast("long") - low) / width).cast("int")
    rows = df.where(F.col(column).between(low, high)).groupBy(place.alias("bin")).count().collect()
    found = {r["bin"]: r["count"] for r in rows}
    return [found.get(k, 0) for k in range(-(-(high - low + 1) // width))]


def dense_range(counts: list[int], low: int, high: int, share: float = 0.99) -> tuple[int, int]:
    """The narrowest run of a histogram's stretches with that share of the rows: what an offset should span, patches taking the rest."""
    width = -(-(high - low + 1) // len(counts)) if counts else 1
    wanted, best, start, held = share * sum(counts), (0, len(counts) - 1), 0, 0
    for end, n in enumerate(counts):
        held += n
        while held - counts[start] >= wanted:
            held -= counts[start]
            start += 1
        if held >= wanted and end - start < best[1] - best[0]:
            best = (start, end)
    return low + best[0] * width, min(high, low + (best[1] + 1) * width - 1)


def holds(df: DataFrame, fd: FD) -> bool:
    """Whether a dependency is true of the data."""
    both = df.select(fd.lhs, F.struct(*fd.rhs).alias("r")).distinct()
    return both.groupBy(fd.lhs).count().where("count > 1").isEmpty()


def fd_closure(fds: list[FD], equal: list[tuple[str, str]] = ()) -> dict[str, set[str]]:
    """Everything each single column determines, by the usual inference axioms."""
    direct: dict[str, set[str]] = {}
    for fd in fds:
        direct.setdefault(fd.lhs, set()).update(fd.rhs)
    for a, b in equal:
        direct.setdefault(a, set()).add(b)
        direct.setdefault(b, set()).add(a)
    out = {}
    for start in direct:
        reached, todo = {start}, [start]
        while todo:
            for c in direct.get(todo.pop(), ()):
                if c not in reached:
                    reached.add(c)
                    todo.append(c)
        out[start] = reached - {start}
    return out


def fds_of_keys(columns: list[str], keys: dict[str, tuple[str, ...]], equal: list[tuple[str, str]] = ()) -> tuple[FD, ...]:
    """Dependencies among the given columns that declared keys and join equalities imply."""
    closed = fd_closure([FD(k, v) for k, v in keys.items()], equal)
    return tuple(FD(k, tuple(c for c in columns if c in closed[k]), "keys") for k in closed if k in columns and closed[k] & set(columns))


# --- from the query --------------------------------------------------------------------------------------------------

_ATTRIBUTE = r"(\w+)#(\d+)L?"
_LITERAL = r"(-?\d+(?:\.\d+)?(?:E-?\d+)?|\d{4}-\d\d-\d\d(?: \d\d:\d\d:\d\d(?:\.\d+)?)?)"
_BOUND = re.compile(rf"\(?{_ATTRIBUTE} (<=|>=|<|>|=) {_LITERAL}\)?")
_MEMBERS = re.compile(rf"{_ATTRIBUTE} (?:IN|INSET) \(?([^()]*)\)")
_PAIR = re.compile(rf"\({_ATTRIBUTE} < (?:cast\()?(?:{_ATTRIBUTE} \+ (?:INTERVAL )?'?(\d+)'? (?:MONTH|month)|add_months\({_ATTRIBUTE}, (\d+)\))")
_EQUAL = re.compile(rf"\({_ATTRIBUTE} = {_ATTRIBUTE}\)")
#: Expressions that a column's bounds carry over: as it is, a timestamp's date, a date's year.
_ALIAS = {
    "same": re.compile(rf"(?<![\w(]){_ATTRIBUTE} AS {_ATTRIBUTE}"),
    "date": re.compile(rf"cast\({_ATTRIBUTE} as date\) AS {_ATTRIBUTE}"),
    "year": re.compile(rf"year\((?:cast\()?{_ATTRIBUTE}(?: as date\))?\) AS {_ATTRIBUTE}"),
}


def _optimised(df: DataFrame):
    """The optimised plan; None in a session without one to look into, such as a remote one."""
    query = getattr(df, "_jdf", None)
    return None if query is None else query.queryExecution().optimizedPlan()


def _constraints(df: DataFrame) -> str:
    plan = _optimised(df)
    return "" if plan is None else plan.constraints().mkString("\n")


def _conjuncts(text: str) -> list[str]:
    """The parts of a condition that all must hold."""
    text, depth, start, out = text.strip(), 0, 0, []
    if text.startswith("("):
        for k, c in enumerate(text):
            depth += (c == "(") - (c == ")")
            if depth == 0:
                if k == len(text) - 1:
                    inner = _conjuncts(text[1:-1])
                    return inner if len(inner) > 1 else [text]
                break
    depth = 0
    for k, c in enumerate(text):
        depth += (c == "(") - (c == ")")
        if depth == 0 and text.startswith(" AND ", k):
            out += _conjuncts(text[start:k])
            start = k + 5
    return [*out, *_conjuncts(text[start:])] if out else [text]


def _day(literal: str) -> int:
    import datetime

    return (datetime.date.fromisoformat(literal[:10]) - datetime.date(1970, 1, 1)).days


def _bound(sign: str, literal: str, kind: str) -> tuple[float | None, float | None] | None:
    """Low and high of a column of a kind, in block units; bounds of whole numbers are drawn in."""
    dated = bool(re.match(r"\d{4}-\d\d-\d\d", literal))
    if kind in ("string", "binary", "timestamp") or dated != (kind == "date"):
        return None
    if dated:
        value, whole = _day(literal), len(literal) == 10 or literal.endswith(" 00:00:00")
        # A date of which a timestamp is compared: the day itself may hold, unless it begins at the bound.
        low = value + 1 if sign == ">" and len(literal) == 10 else value
        high = value - 1 if sign == "<" and whole else value
    else:
        value = float(literal) * (10 ** int(kind[8:-1]) if kind.startswith("decimal") else 1)
        step = 0 if kind == "double" else 1
        low, high = value + (step if sign == ">" else 0), value - (step if sign == "<" else 0)
    return (low if sign in (">", ">=", "=") else None, high if sign in ("<", "<=", "=") else None)


def _narrowed(a: tuple, b: tuple | None) -> tuple:
    pick = lambda f, x, y: x if y is None else y if x is None else f(x, y)
    return a if b is None else (pick(max, a[0], b[0]), pick(min, a[1], b[1]))


def lineage(df: DataFrame) -> dict[str, tuple[str, str]]:
    """Output column to how it follows from a base column (same, date, or year) and that column's name."""
    plan = _optimised(df)
    if plan is None:
        return {}
    text = plan.toString()
    made = {new: (how, name, old) for how, pattern in _ALIAS.items() for name, old, _, new in pattern.findall(text)}
    out = {}
    for name, number in re.findall(_ATTRIBUTE, plan.output().mkString(",")):
        how, base, at = "same", name, number
        while at in made:
            step, base, at = made[at]
            how = step if step != "same" and how != "year" else how
        out[name] = (how, base)
    return out


def ranges_from_query(df: DataFrame) -> dict[str, tuple[float | None, float | None]]:
    """Bounds of output columns that the predicates imply, in block units.

    Predicates on a base column count for a date or a year that is drawn from it. Only conditions that every row of the
    column has passed are looked at: constraints of the result, and filters over the column's own relation.
    """
    plan = _optimised(df)
    if plan is None:
        return {}
    text = plan.toString()
    said: dict[str, list[tuple[str, str]]] = {}
    conditions = _constraints(df).split("\n")
    for line in re.findall(r"Filter (.*)", text):
        conditions += _conjuncts(line)
    for condition in conditions:
        if m := _BOUND.fullmatch(condition.strip()):
            said.setdefault(m[2], []).append((m[3], m[4]))
    made = {new: (how, old) for how, pattern in _ALIAS.items() for _, old, _, new in pattern.findall(text)}

    def of(number: str, kind: str) -> tuple:
        found = (None, None)
        for sign, literal in said.get(number, ()):
            found = _narrowed(found, _bound(sign, literal, kind))
        if number in made:
            how, old = made[number]
            if how == "year":
                import datetime

                days = of(old, "date")
                found = _narrowed(found, tuple(None if d is None else (datetime.date(1970, 1, 1) + datetime.timedelta(days=int(d))).year for d in days))
            else:
                found = _narrowed(found, of(old, "date" if how == "date" else kind))
        return found

    kinds = {f.name: kind_of(f.dataType) for f in df.schema.fields}
    found = {name: of(number, kinds[name]) for name, number in re.findall(_ATTRIBUTE, plan.output().mkString(",")) if name in kinds}
    return {name: ends for name, ends in found.items() if ends != (None, None)}


def values_from_query(df: DataFrame) -> dict[str, tuple[str, ...]]:
    """The few values that a list in a predicate leaves to a text or whole-number column."""
    kinds = {f.name: kind_of(f.dataType) for f in df.schema.fields}
    out = {}
    for c, _, members in _MEMBERS.findall(_constraints(df)):
        found = sorted({x.strip() for x in members.split(",") if x.strip()})
        if kinds.get(c) == "string":
            out[c] = tuple(found)
        elif kinds.get(c) in ("int32", "int64") and all(re.fullmatch(r"-?\d+", x) for x in found):
            out[c] = tuple(sorted(map(int, found)))
    return out


def pairs_from_query(df: DataFrame) -> tuple[PairFact, ...]:
    """Date columns that the predicates keep within months of another one."""
    found = {(a, b or d, int(n or m)) for a, _, b, _, n, d, _, m in _PAIR.findall(_constraints(df))}
    return tuple(PairFact(a, b, n) for a, b, n in sorted(found) if a in df.columns and b in df.columns)


def order_from_query(df: DataFrame) -> tuple[str, ...]:
    """The leading columns of the plan's output order."""
    plan = _optimised(df)
    text = "" if plan is None else plan.outputOrdering().mkString("\n")
    return tuple(m for m in re.findall(r"^(\w+)#\d+L? ASC", text, re.M))


def keys_from_query(df: DataFrame) -> list[set[str]]:
    """Column sets that the plan knows to be unique."""
    plan = _optimised(df)
    text = "" if plan is None else plan.distinctKeys().mkString("\n")
    return [set(re.findall(r"(\w+)#\d+", line)) for line in text.split("\n") if "#" in line]


def equalities_from_query(df: DataFrame) -> list[tuple[str, str]]:
    """Columns that inner and semi joins of the plan make equal; a name that stands for several columns is left out."""
    plan = _optimised(df)
    text = "" if plan is None else plan.toString()
    numbers: dict[str, set[str]] = {}
    for name, number in re.findall(_ATTRIBUTE, text):
        numbers.setdefault(name, set()).add(number)
    joins = "\n".join(line for line in text.split("\n") if re.search(r"Join (Inner|LeftSemi)\b", line))
    return sorted({(a, b) for a, _, b, _ in _EQUAL.findall(joins) if len(numbers[a]) == len(numbers[b]) == 1})


def fds_from_query(df: DataFrame, keys: dict[str, tuple[str, ...]]) -> tuple[FD, ...]:
    """Dependencies of the result: declared keys of the tables, the joins' equalities, and keys that the plan knows."""
    out = list(fds_of_keys(list(df.columns), keys, equalities_from_query(df)))
    for unique in keys_from_query(df):
        if len(unique) == 1 and (rest := tuple(c for c in df.columns if c not in unique)):
            out.append(FD(next(iter(unique)), rest, "distinct"))
    return tuple(out)


def facts_from_query(df: DataFrame, tables: dict[str, ColumnFacts], keys: dict[str, tuple[str, ...]], rows: int) -> Facts:
    """What is known of a result before it exists: its text's predicates, keys and order over the tables' statistics.

    Statistics of a base column bound the result's column of the same name and type, predicates bound it further. What is
    only estimated, such as the number of rows, makes no plan wrong: values that weren't foreseen are patched.
    """
    ranges, members, origin = ranges_from_query(df), values_from_query(df), lineage(df)
    columns = {}
    for f in df.schema.fields:
        how, name = origin.get(f.name, ("same", f.name))
        kind, base = kind_of(f.dataType), None if how == "year" else tables.get(name)
        known = replace(base, name=f.name, runs=None) if base is not None and base.kind == kind else ColumnFacts(f.name, kind)
        if base is None and kind.startswith("decimal"):
            known = replace(known, alphabet="0123456789.-")
        if f.name in ranges and kind != "double":
            low, high = ranges[f.name]
            low = known.low if low is None else int(low) if known.low is None else max(int(low), known.low)
            high = known.high if high is None else int(high) if known.high is None else min(int(high), known.high)
            values = known.values and tuple(v for v in known.values if (low is None or v >= low) and (high is None or v <= high))
            known = replace(known, low=low, high=high, values=values or None, distinct=len(values) if values else known.distinct)
        if f.name in members:
            known = replace(known, values=members[f.name], distinct=len(members[f.name]))
        columns[f.name] = known
    return Facts(rows, columns, pairs_from_query(df), fds_from_query(df, keys), order_from_query(df), exact=False)


def raw_bytes(df: DataFrame, convention: str = "text") -> DataFrame:
    """Uncompressed size: canonical texts, or the usual binary widths."""
    parts = []
    for f in df.schema.fields:
        kind = kind_of(f.dataType)
        if kind == "binary":
            parts.append(F.octet_length(F.to_json(F.struct(F.col(f.name)))))
        elif convention == "text" or kind == "string":
            parts.append(F.octet_length(F.col(f.name).cast("string")))
        else:
            parts.append(F.lit(4 if kind in ("int32", "date") else 8))
    return df.agg(F.coalesce(F.sum(sum((F.coalesce(p, F.lit(0)) for p in parts), F.lit(0))), F.lit(0)).cast("long").alias("raw_bytes"))


def alphabet_of(values: list, kind: str) -> str:
    """Characters of some values' texts."""
    return "".join(sorted({chr(b) for v in values for b in text_of(v if not isinstance(v, str) else v.encode(), kind)}))
