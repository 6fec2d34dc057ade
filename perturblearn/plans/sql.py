"""Pieces of the SQL twins: the same computation for DuckDB, from which tests and the driver take the right answers."""

from __future__ import annotations

D = 4
LOW52 = "4503599627370496.0"


def comps(make, d: int = D) -> str:
    return "[" + ", ".join(make(j) for j in range(1, d + 1)) + "]"


def add(parts) -> str:
    out = "0e0"
    for p in parts:
        out = f"({out} + {p})"
    return out


def dot(a: str, b: str, d: int = D) -> str:
    return add(f"{a}[{j}] * {b}[{j}]" for j in range(1, d + 1))


def hash52(*parts: str) -> str:
    joined = ", ".join(parts)
    return f"('0x' || substr(md5(concat_ws('|', {joined})), 1, 13))::BIGINT"


def _key(*parts: str) -> str:
    told = ", ".join(f"coalesce(length(({p})::VARCHAR)::VARCHAR || ':' || ({p})::VARCHAR, '-')" for p in parts)
    return f"concat_ws('|', {told})"


def draw(digest: str, place: str) -> str:
    return f"((('0x' || substr({digest}, {place} * 13 + 1, 13))::BIGINT + 0.5e0) / {LOW52}::DOUBLE)"


def uniform(*parts: str) -> str:
    return draw(f"sha256({_key(*parts)})", "0")


def nth(j: str, *key: str) -> str:
    """The number of dimension j, from 1, of the vector of draws of a key."""
    return draw(f"sha256({_key(*key, f'({j} - 1) // 4')})", f"(({j} - 1) % 4)")


def laplace(u: str) -> str:
    return f"(-sign({u} - 0.5e0) * ln(1 - 2 * abs({u} - 0.5e0)))"


def normal(u: str, v: str) -> str:
    return f"(sqrt(-2 * ln({u})) * cos(2e0 * pi() * {v}))"


LINES = """
li AS (SELECT *, md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, CAST(ROUND(l_quantity * 100) AS BIGINT), CAST(ROUND(l_extendedprice * 100) AS BIGINT), CAST(ROUND(l_discount * 100) AS BIGINT), CAST(ROUND(l_tax * 100) AS BIGINT), l_returnflag, l_linestatus, date_diff('day', DATE '1970-01-01', l_shipdate::DATE))) AS dg FROM lineitem),
lk AS (SELECT dg || '#' || row_number() OVER (PARTITION BY dg) AS rec_id, [l_quantity, l_extendedprice, l_discount, l_tax] AS x, CASE WHEN l_extendedprice / 105000 > l_quantity / 50 THEN 1 ELSE -1 END AS label, CASE WHEN l_returnflag = 'R' THEN 1 ELSE -1 END AS flag FROM li),
s2 AS (SELECT *, ('0x' || substr(md5('split|' || rec_id), 1, 13))::BIGINT % 10 = 0 AS is_test FROM lk)"""


def normalized(of: str = "s2", norm: str = "l1", d: int = D) -> str:
    bound = ", ".join(f"min(x[{j}]) AS a{j}, max(x[{j}]) AS b{j}" for j in range(1, d + 1))
    scaled = comps(lambda j: f"CASE WHEN b{j} - a{j} > 0 THEN (x[{j}] - a{j}) / (b{j} - a{j}) ELSE 0e0 END", d)
    length = {"l1": add(f"abs(sc[{j}])" for j in range(1, d + 1)), "l2": f"sqrt({add(f'sc[{j}] * sc[{j}]' for j in range(1, d + 1))})", "linf": "list_max(list_transform(sc, lambda v: abs(v)))"}[norm]
    return f"""bnd AS (SELECT {bound} FROM {of} WHERE NOT is_test),
sca AS (SELECT {of}.*, {scaled} AS sc FROM {of}, bnd),
nrm AS (SELECT *, {length} AS len FROM sca),
nu AS (SELECT *, {comps(lambda j: f"CASE WHEN len > 0 THEN sc[{j}] / len ELSE sc[{j}] END", d)} AS u FROM nrm),
nz AS (SELECT *, {comps(lambda j: f"u[{j}] * label", d)} AS z FROM nu)"""


BASE = f"WITH {LINES},\n{normalized()}"


def noisy(vec: str, scale: str, *key: str, d: int = D) -> str:
    return comps(lambda j: f"{vec}[{j}] + {laplace(nth(str(j), *key))} * {scale}", d)


def noise(scale: str, *key: str, d: int = D) -> str:
    return comps(lambda j: f"{laplace(nth(str(j), *key))} * {scale}", d)


def order(seed, visit: str = "1", key: str = "rec_id") -> str:
    return f"lpad(({visit})::VARCHAR, 6, '0') || '|' || md5('walk|{seed}|' || ({visit})::VARCHAR || '|' || {key})"


def lean_fold(of: str, vec: str, loss: str = "hinge", by: str = "", half: str | None = None, noise: str | None = None, lam: str = "0.0001e0", d: int = D) -> str:
    """SELECT of t and w of walks over single vectors in `of` (ord, `vec`): only sums of pulls are kept. With `half` (SQL)
    the mean of the iterates after so many updates; `noise` is a column of vectors to be taken off."""
    zero = "[" + ", ".join(["0e0"] * d) + "]"
    margin = f"({dot('a.u', 'e.z', d)}) / ({lam} * a.t)"
    pulls = f"a.t = 0 OR {margin} < 1" if loss == "hinge" else ""
    off = (lambda j: f" - e.n[{j}]") if noise else (lambda j: "")
    if loss == "hinge":
        new = comps(lambda j: f"CASE WHEN {pulls} THEN a.u[{j}] + e.z[{j}] ELSE a.u[{j}] END{off(j)}", d)
    else:
        c = f"(1e0 / (1e0 + exp(greatest(-700e0, least(700e0, CASE WHEN a.t = 0 THEN 0e0 ELSE {margin} END)))))"
        new = comps(lambda j: f"a.u[{j}] + {c} * e.z[{j}]{off(j)}", d)
    keeps = f", 's': CASE WHEN a.t > {half} THEN {comps(lambda j: f'a.s[{j}] + a.u[{j}] / ({lam} * a.t)', d)} ELSE a.s END, 'h': e.h" if half else ""
    first = f", 's': {zero}, 'h': h" if half else ""
    drawn = (f", 'n': {noise}", ", 'n': e.n", f", 'n': {zero}") if noise else ("", "", "")
    out = comps(lambda j: f"(m.s[{j}] + m.u[{j}] / ({lam} * m.t)) / (m.t - m.h)" if half else f"m.u[{j}] / ({lam} * m.t)", d)
    if half:
        half_of = f"(SELECT *, (count(*) OVER ()) // 2 AS h FROM {of})"
        keeps = keeps.replace(f"a.t > {half}", "a.t > a.h")
    else:
        half_of = of
    start = f"{{'z': {zero}, 'u': {zero}, 't': 0::BIGINT{drawn[2]}{', ' + repr('s') + ': ' + zero + ', ' + repr('h') + ': 0::BIGINT' if half else ''}}}"
    if half:
        start = start.replace("'h': 0::BIGINT", "'h': any_value(h)::BIGINT")
    group = f" GROUP BY {by}" if by else ""
    keys = f"{by}, " if by else ""
    return f"""SELECT {keys}m.t AS t, {out} AS w FROM (SELECT {keys}list_reduce(list({{'z': {vec}, 'u': {zero}, 't': 0::BIGINT{drawn[0]}{first.replace("'h': h", "'h': h::BIGINT")}}} ORDER BY ord),
  lambda a, e: {{'z': e.z, 'u': {new}, 't': a.t + 1{drawn[1]}{keeps}}}, {start}) AS m FROM {half_of}{group})"""


def coefficient(loss: str, margin: str) -> str:
    return f"CASE WHEN {margin} < 1 THEN 1e0 ELSE 0e0 END" if loss == "hinge" else f"1e0 / (1e0 + exp(greatest(-700e0, least(700e0, {margin}))))"


def fold(of: str, by: list[str], loss: str = "hinge", lam: str = "0.0001e0", average: str = "none", steps: int = 0, project: bool = False, d: int = D) -> str:
    """SELECT of `by`, t and w over the elements (ord, b, n) in `of`."""
    zero = "[" + ", ".join(["0e0"] * d) + "]"
    half = steps // 2 if average == "suffix" else 1 << 62
    pull = lambda j: f"list_sum(list_transform(e.b, lambda z: z[{j}] * ({coefficient(loss, dot('a.w', 'z', d))}))) / len(e.b)"
    moved = comps(lambda j: f"(1 - 1e0 / a.t) * a.w[{j}] + ({pull(j)} - e.n[{j}]) / ({lam} * a.t)", d)
    if project:
        moved = f"list_transform([{moved}], lambda v: {comps(lambda j: f'v[{j}] * least(1e0, coalesce((1 / sqrt({lam})) / nullif(sqrt({add(f'v[{i}] * v[{i}]' for i in range(1, d + 1))}), 0), 1e0))', d)})[1]"
    sums = comps(lambda j: f"a.s[{j}] + CASE WHEN a.t - 1 > {half} THEN a.w[{j}] ELSE 0e0 END", d)
    keys = "".join(f"{b}, " for b in by)
    group = f" GROUP BY {', '.join(by)}" if by else ""
    made = "m.w" if average == "none" else comps(lambda j: f"(m.s[{j}] + m.w[{j}]) * (1e0 / {float(steps - half)}e0)", d).replace(".0e0)", "e0)")
    return f"""SELECT {keys}m.t - 1 AS t, {made} AS w FROM (SELECT {keys}list_reduce(list({{'b': b, 'n': n, 'w': {zero}, 's': {zero}, 't': 0::BIGINT}} ORDER BY ord),
  lambda a, e: {{'b': e.b, 'n': e.n, 'w': {moved}, 's': {sums}, 't': a.t + 1}}, {{'b': [{zero}], 'n': {zero}, 'w': {zero}, 's': {zero}, 't': 1::BIGINT}}) AS m FROM {of}{group})"""


def flat(of: str, keys: str, vec: str, digits: int = 6) -> str:
    return f"SELECT {keys}, dim::BIGINT AS dim, round({vec}[dim], {digits}) + 0e0 AS value FROM {of}, (SELECT unnest(range(1, {D + 1})) AS dim)"
