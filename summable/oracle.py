"""DuckDB SQL for the same functions: HUGEINT arithmetic over the literals of a specification."""

from __future__ import annotations

from .functions import hashing
from .model import SLICE, SketchSpec

P = hashing.PRIME


def key_sql(element: str, kind: str = "int") -> str:
    if kind == "int":
        return f"((({element})::BIGINT % {P}) + {P}) % {P}"
    if kind == "md5":
        return f"('0x' || substr(md5(({element})::VARCHAR), 1, 15))::BIGINT"
    raise ValueError(f"no SQL for keys of kind {kind}")


def poly_sql(key: str, coeffs) -> str:
    """A polynomial's value; coefficients are numbers or column names."""
    lead, *rest = coeffs
    out = f"({lead})::HUGEINT"
    for c in rest:
        out = f"(({out} * {key} + {c}) % {P})"
    return f"{out}::BIGINT"


def sign_sql(value: str, bit: int) -> str:
    return f"(1 - 2 * (({value} >> {bit}) & 1))"


def values_ctes(updates_sql: str, spec: SketchSpec) -> str:
    """CTEs u (the updates), k (with key) and v (with grp and sign values); all other columns stay."""
    vals = ", ".join(f"{poly_sql('key', hashing.sign_coefficients(spec, r, p))} AS s{r}_{p}" for r in range(spec.rows) for p in range(spec.slices))
    return (
        f"u AS ({updates_sql}), k AS (SELECT *, {key_sql('element', spec.key_kind)} AS key FROM u), "
        f"v AS (SELECT *, ({poly_sql('key', hashing.group_coefficients(spec))} % {spec.groups})::INTEGER AS grp, {vals} FROM k)"
    )


def counter_terms(spec: SketchSpec) -> list[str]:
    return [sign_sql(f"s{r}_{b // SLICE}", b % SLICE) for r in range(spec.rows) for b in range(spec.width)]


def sketch_ctes(updates_sql: str, spec: SketchSpec, by: tuple[str, ...] = ()) -> str:
    """The CTEs above and sk(by..., grp, c0.., mass, updates)."""
    keys = "".join(f"{b}, " for b in by)
    sums = ", ".join(f"sum({t} * cnt)::BIGINT AS c{i}" for i, t in enumerate(counter_terms(spec)))
    return f"{values_ctes(updates_sql, spec)}, sk AS (SELECT {keys}grp, {sums}, sum(cnt)::BIGINT AS mass, count(*)::BIGINT AS updates FROM v GROUP BY {keys}grp)"


def f2_sql(spec: SketchSpec, how: str = "mean", prefix: str = "c") -> str:
    square = lambda i: f"{prefix}{i}::HUGEINT * {prefix}{i}"
    if how == "mean":
        return f"({' + '.join(square(i) for i in range(spec.counters))})::DOUBLE / {spec.counters}"
    rows = [f"({' + '.join(square(r * spec.width + i) for i in range(spec.width))})::DOUBLE / {spec.width}" for r in range(spec.rows)]
    low, high = (spec.rows - 1) // 2 + 1, spec.rows // 2 + 1
    listed = f"list_sort([{', '.join(rows)}])"
    return f"({listed}[{low}] + {listed}[{high}]) / 2"


def counters_list(spec: SketchSpec) -> str:
    return ", ".join(f"c{i}" for i in range(spec.counters))
