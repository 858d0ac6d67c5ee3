"""The same counts as DuckDB SQL, so that results can be compared value by value.

Portable hashes make both engines see the same bits: the first 16 hex digits of a digest, unsigned there and
signed here. The texts are built from small pieces: hashes, registers, sums, estimate.
"""

from __future__ import annotations

from ndv.functions import constants as C
from ndv.spec import SketchSpec


def hash_sql(text: str, kind: str = "md5") -> str:
    return f"('0x' || substr({kind}({text}), 1, 16))::UBIGINT"


def rank_sql(word: str, width: int) -> str:
    return f"(CASE WHEN {word} = 0 THEN {width + 1} ELSE {width} - length(bin({word})) + 1 END)"


def low_sql(x: str, bits: int) -> str:
    return f"({x} & {(1 << bits) - 1})"


def rho_sql(h: str, p: int, bits: int = 64) -> str:
    return rank_sql(low_sql(h, bits - p), bits - p)


def keys(by: list[str], more: str = "") -> str:
    return "".join(f"{c}, " for c in by) + more


def group(by: list[str], more: str = "") -> str:
    names = [*by, *([more] if more else [])]
    return f"GROUP BY {', '.join(names)}" if names else ""


def hashes(source: str, by: list[str], text: str, kind: str = "md5", bits: int = 64) -> str:
    """SELECT of by and h from a FROM clause; ``by`` are output names of the clause's columns."""
    h = hash_sql(text, kind)
    if bits < 64:
        h = f"({h} >> {64 - bits})"
    return f"SELECT {keys(by)} {h} AS h FROM {source}"


def registers(hashed: str, by: list[str], p: int, bits: int = 64) -> str:
    return f"SELECT {keys(by)} (h >> {bits - p})::BIGINT AS idx, max({rho_sql('h', p, bits)})::INTEGER AS r FROM ({hashed}) {group(by, '(h >> ' + str(bits - p) + ')')}"


def sums(regs: str, by: list[str]) -> str:
    return f"SELECT {keys(by)} coalesce(sum(pow(2.0, -r)), 0.0) AS sum_pow, count(r)::BIGINT AS occupied FROM ({regs}) {group(by)}"


def raw_sql(p: int) -> str:
    m = 1 << p
    return f"({C.alpha(m) * m * m!r}::DOUBLE / (sum_pow + ({m} - occupied)))"


def linear_sql(m: int, zeros: str) -> str:
    return f"(CASE WHEN {zeros} > 0 THEN {float(m)!r}::DOUBLE * ln({float(m)!r}::DOUBLE / ({zeros})) END)"


def points_sql(p: int) -> str:
    return "VALUES " + ", ".join(f"({float(r)!r}::DOUBLE, {float(b)!r}::DOUBLE)" for _, r, b in C.points(p))


def with_bias(rows: str, by: list[str], p: int, k: int = 6, weights: str = "distance") -> str:
    """``rows`` (with column raw) and the bias at each raw estimate, up to 5m."""
    w = "1.0 / (far + 1e-9)" if weights == "distance" else "1.0"
    m = 1 << p
    return f"""
        SELECT * FROM (SELECT *, row_number() OVER () AS _id FROM ({rows})) _g LEFT JOIN (
            SELECT _n, sum(({w}) * bias) / sum({w}) AS bias FROM (
                SELECT _id AS _n, abs(pt.raw - g.raw) AS far, pt.bias AS bias,
                    row_number() OVER (PARTITION BY _id ORDER BY abs(pt.raw - g.raw), pt.bias) AS place
                FROM (SELECT raw, row_number() OVER () AS _id FROM ({rows})) g, (SELECT col0 AS raw, col1 AS bias FROM ({points_sql(p)}) v(col0, col1)) pt
                WHERE g.raw <= {5.0 * m!r}) WHERE place <= {k} GROUP BY _n) _b ON _g._id = _b._n"""


def dense(summed: str, by: list[str], spec: SketchSpec) -> str:
    """``by..., estimate, raw, zeros`` from sums."""
    p, m = spec.p, spec.m
    first = f"SELECT *, {raw_sql(p)} AS raw, {m} - occupied AS zeros FROM ({summed})"
    kind = spec.small_range
    if kind in ("debiased_only", "threshold"):
        # a window without order numbers the rows of one materialized table
        first = f"WITH _s AS MATERIALIZED ({first} ORDER BY ALL), _d AS ({with_bias('SELECT * FROM _s', by, p, spec.neighbours, spec.weights)}) SELECT *, raw - coalesce(bias, 0.0) AS debiased FROM _d"
    linear = linear_sql(m, "zeros")
    pick = {
        "ideal": "CASE WHEN zeros > 0 THEN 0.0 ELSE raw END",
        "raw": "raw",
        "linear": f"CASE WHEN raw <= {2.5 * m!r} AND zeros > 0 THEN {linear} ELSE raw END",
        "linear_only": linear,
        "debiased_only": "debiased",
        "threshold": f"CASE WHEN coalesce({linear}, debiased) <= {float(C.threshold(p)) if kind == 'threshold' else 0.0!r} THEN coalesce({linear}, debiased) ELSE debiased END",
    }[kind]
    if spec.large_range:
        end = float(1 << spec.hash_bits)
        pick = f"CASE WHEN ({pick}) > {end / 30!r} THEN -{end!r} * ln(1 - ({pick}) / {end!r}) ELSE ({pick}) END"
    return f"SELECT {keys(by)} {pick} AS estimate, raw, zeros FROM ({first})"


def codes(hashed: str, by: list[str], spec: SketchSpec) -> str:
    """``by..., i, code``: merged items of the sparse list."""
    p, q = spec.p, spec.list_p
    index = f"(h >> {64 - q})::BIGINT"
    rank = f"({rho_sql('h', q)})::BIGINT"
    if spec.sparse == "code":
        bare = f"({index} & {(1 << (q - p)) - 1}) = 0"
        item = f"CASE WHEN {bare} THEN ({index} * 128 + {rank} * 2 + 1) ELSE {index} * 2 END"
    else:
        item = f"({index} * 64 + {rank})"
    return f"SELECT {keys(by)} i, max(code) AS code FROM (SELECT {keys(by)} {index} AS i, {item} AS code FROM ({hashed})) {group(by, 'i')}"


def varint_sql(x: str) -> str:
    return "(CASE " + " ".join(f"WHEN {x} < {1 << (7 * n)} THEN {n}" for n in range(1, 9)) + " ELSE 9 END)"


def item_register_sql(spec: SketchSpec) -> tuple[str, str]:
    """(index, rank) at p of column code with index i."""
    more = spec.list_p - spec.p
    index = f"(i >> {more})"
    stored = f"((code >> 1) & 63) + {more}" if spec.sparse == "code" else f"(code & 63) + {more}"
    implied = rank_sql(low_sql("i", more), more) if more else stored
    flagged = "(code & 1) = 1" if spec.sparse == "code" else f"{low_sql('i', more)} = 0"
    return index, f"(CASE WHEN {flagged} THEN {stored} ELSE {implied} END)::INTEGER"


def sparse(hashed: str, by: list[str], spec: SketchSpec) -> str:
    """``by..., estimate, format, n_codes, bits`` of sparse lists that turn into registers beyond the budget."""
    over = f"PARTITION BY {', '.join(by)}" if by else ""
    merged = codes(hashed, by, spec)
    if spec.sparse in ("same_p", "fixed"):
        sized = f"SELECT *, count(*) OVER ({over}) * {32 if spec.sparse == 'fixed' else spec.p + 6} AS bits FROM ({merged})"
    else:
        bare = "(CASE WHEN (code & 1) = 1 THEN i * 128 + 1 ELSE i * 2 END)" if spec.sparse == "code" else "(i * 64)"
        delta = "s" if spec.sparse == "varint" else f"s - coalesce(lag(s) OVER ({over} ORDER BY s), 0)"
        sized = f"SELECT *, (sum({varint_sql('d')}) OVER ({over}) * 8)::BIGINT AS bits FROM (SELECT *, {delta} AS d FROM (SELECT *, {bare} AS s FROM ({merged})))"
    index, rank = item_register_sql(spec)
    always = "TRUE" if spec.sparse == "same_p" else f"bits > {spec.budget_bits}"
    rows = f"SELECT {keys(by)} bits, CASE WHEN {always} THEN {index} ELSE -1 END AS idx, CASE WHEN {always} THEN {rank} END AS r FROM ({sized})"
    regs = f"SELECT {keys(by)} bits, idx, max(r) AS r, count(*) AS n FROM ({rows}) {group(by, 'bits, idx')}"
    summed = f"SELECT {keys(by)} max(bits) AS bits, coalesce(sum(pow(2.0, -r)), 0.0) AS sum_pow, count(r)::BIGINT AS occupied, sum(n)::BIGINT AS n_codes FROM ({regs}) {group(by)}"
    full = dense(summed, [*by, "bits", "n_codes"], spec)
    thin = "estimate" if spec.sparse == "same_p" else linear_sql(1 << spec.p_sparse, f"({1 << spec.p_sparse} - n_codes)")
    return f"""
        SELECT {keys(by)} CASE WHEN bits > {spec.budget_bits} THEN estimate ELSE {thin} END AS estimate,
            CASE WHEN bits > {spec.budget_bits} THEN 'dense' ELSE 'sparse' END AS format,
            CASE WHEN bits <= {spec.budget_bits} THEN n_codes END AS n_codes, bits
        FROM ({full})"""


def estimates(hashed: str, by: list[str], spec: SketchSpec) -> str:
    """``by..., estimate`` rounded to four digits."""
    if spec.sparse == "none":
        inner = dense(sums(registers(hashed, by, spec.p, spec.hash_bits), by), by, spec)
    else:
        inner = sparse(hashed, by, spec)
    return f"SELECT {keys(by)} round(estimate, 4) AS estimate FROM ({inner})"
