"""SQL that answers the registered queries by brute force on the same tables."""

from __future__ import annotations

R = 8

SALES = "orders o JOIN lineitem l ON l.l_orderkey = o.o_orderkey"
PART = " JOIN part p ON p.p_partkey = l.l_partkey"
CUSTOMER = " JOIN customer c ON c.c_custkey = o.o_custkey"
MONTH = "CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT)"
BRAND = "CAST(substr(p_brand, 7) AS BIGINT)"
EVENT = "CAST(list_position(['click','error','purchase','signup','view'], event_type) - 1 AS BIGINT)"
SLOT = "CAST(dayofweek(ts) * 48 + hour(ts) * 2 + minute(ts) // 30 AS BIGINT)"

TENSORS = {
    "cbm": (3, f"SELECT DISTINCT o_custkey AS i1, {BRAND} AS i2, {MONTH} AS i3 FROM {SALES}{PART}"),
    "nbm": (3, f"SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS i1, {BRAND} AS i2, {MONTH} AS i3 FROM {SALES}{PART}{CUSTOMER}"),
    "spm": (3, "SELECT DISTINCT l_suppkey AS i1, l_partkey AS i2, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS BIGINT) AS i3 FROM lineitem"),
    "cpm": (3, f"SELECT DISTINCT o_custkey AS i1, l_partkey AS i2, {MONTH} AS i3 FROM {SALES}"),
    "uts": (3, f"SELECT DISTINCT user_id AS i1, {EVENT} AS i2, {SLOT} AS i3 FROM events"),
    "t2": (2, f"SELECT DISTINCT o_custkey AS i1, l_partkey AS i2 FROM {SALES}"),
    "t4": (
        4,
        f"SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS i1, {BRAND} AS i2, CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS i3, "
        f"{MONTH} AS i4 FROM {SALES}{PART}{CUSTOMER}",
    ),
}


def cols(n: int) -> str:
    return ", ".join(f"i{k + 1}" for k in range(n))


def factor_ctes(n: int, centred: bool = True) -> str:
    """CTEs f1.. with idx and v0..v7 over the CTE obs."""
    out = []
    for k in range(n):
        own, follow = f"i{k + 1}", f"i{(k + 1) % n + 1}"
        parts = []
        for r in range(R):
            count = f"SUM(CASE WHEN {follow} % {R} = {r} THEN 1 ELSE 0 END)"
            parts.append(f"CAST({f'{R} * {count} - COUNT(*)' if centred else count} AS BIGINT) AS v{r}")
        out.append(f"f{k + 1} AS (SELECT {own} AS idx, {', '.join(parts)} FROM obs GROUP BY {own})")
    return ", ".join(out)


def score(n: int, names: list[str] | None = None) -> str:
    names = names or [f"f{k + 1}" for k in range(n)]
    return " + ".join(" * ".join(f"{t}.v{r}" for t in names) for r in range(R))


def sq(table: str) -> str:
    return "(" + " + ".join(f"{table}.v{r} * {table}.v{r}" for r in range(R)) + ")"


def lp(table: str, p: int) -> str:
    if p == 2:
        return f"sqrt(CAST({sq(table)} AS DOUBLE))"
    inner = " + ".join(f"pow(abs(CAST({table}.v{r} AS DOUBLE)), {p})" for r in range(R))
    return f"pow({inner}, 1.0 / {p})"


def base(tensor: str, centred: bool = True) -> tuple[int, str]:
    n, sql = TENSORS[tensor]
    return n, f"WITH obs AS ({sql}), {factor_ctes(n, centred)}"


def cells(n: int, where: str = "", value: str | None = None) -> str:
    ids = ", ".join(f"f{k + 1}.idx AS i{k + 1}" for k in range(n))
    froms = " CROSS JOIN ".join(f"f{k + 1}" for k in range(n))
    return f"SELECT {ids}, {value or score(n)} AS score FROM {froms}" + (f" WHERE {where}" if where else "")


def topk(tensor: str, k: int = 100, where: str = "", mask: str = "obs", value: str | None = None, kind: str = "BIGINT", more: str = "", centred: bool = True) -> str:
    n, head = base(tensor, centred)
    same = " AND ".join(f"m.i{j + 1} = s.i{j + 1}" for j in range(n))
    return (
        f"{head}{more}, s AS ({cells(n, where, value)}), b AS (SELECT * FROM s WHERE NOT EXISTS (SELECT 1 FROM {mask} m WHERE {same}) "
        f"ORDER BY score DESC, {cols(n)} LIMIT {k}) SELECT CAST(row_number() OVER (ORDER BY score DESC, {cols(n)}) AS INT) AS rank, "
        f"{cols(n)}, CAST(score AS {kind}) AS score FROM b"
    )


def bucket(n: int) -> str:
    text = ", ".join(f"i{k + 1}" for k in range(n))
    return f"CAST(concat('0x', substr(md5(concat_ws(':', {text})), 1, 8)) AS BIGINT) % 10"


def wrap(inner: str, name: str, tail: str) -> str:
    """Use a finished query as CTE ``name`` of another."""
    return f"WITH {name} AS ({inner}) {tail}"


def relu(x: str) -> str:
    return f"greatest({x}, 0)"


def linear(terms: list[str], weights, shift) -> str:
    """Sum of weighted terms and a constant; zero weights are left out."""
    parts = [f"({w:g}) * ({t})" for t, w in zip(terms, weights) if w]
    return " + ".join([*parts, f"({float(shift):g})"])


def net_score(kind: str, p: dict, n: int, names: list[str] | None = None) -> str:
    """The score of a network with the given weights, spelled out over factor columns."""
    names = names or [f"f{k + 1}" for k in range(n)]
    x = [[f"{t}.v{r}" for r in range(R)] for t in names]
    out = p["out.w"].ravel()
    if kind == "mlp":
        flat = [v for row in x for v in row]
        hidden = [relu(linear(flat, p["body.W1"][:, j], p["body.b1"][j])) for j in range(len(out))]
    elif kind == "conv":
        wide = p["mode.W1"].shape[1]
        across = [relu(linear([x[m][r] for m in range(n)], p["mode.W1"][:, c], p["mode.b1"][c])) for r in range(R) for c in range(wide)]
        comp = [relu(linear(across, p["comp.W1"][:, c], p["comp.b1"][c])) for c in range(p["comp.W1"].shape[1])]
        hidden = [relu(linear(comp, p["body.W1"][:, j], p["body.b1"][j])) for j in range(len(out))]
    else:
        hidden = [
            relu(linear([x[m][r] for m in range(n)], p[f"u{r}.W1"][:, k], p[f"u{r}.b1"][k]))
            for r in range(R) for k in range(p[f"u{r}.W1"].shape[1])
        ]
    return linear(hidden, out, p["out.b"][0])


def l1(table: str) -> str:
    return "(" + " + ".join(f"abs({table}.v{r})" for r in range(R)) + ")"


def softplus(x: str) -> str:
    return f"(greatest({x}, 0) + ln(1 + exp(-abs({x}))))"


def split_ctes(n: int) -> str:
    """CTEs train, valid and test over obs."""
    return f"train AS (SELECT * FROM obs WHERE {bucket(n)} < 6), valid AS (SELECT * FROM obs WHERE {bucket(n)} IN (6, 7)), test AS (SELECT * FROM obs WHERE {bucket(n)} >= 8)"


def same(n: int, a: str = "m", b: str = "s") -> str:
    return " AND ".join(f"{a}.i{k + 1} = {b}.i{k + 1}" for k in range(n))


def best(name: str, n: int, k: int, value: str, mask: str = "obs", where: str = "") -> str:
    """CTE ``name``: the k best unmasked cells over f1.. by (score, tuple)."""
    return f"{name} AS (SELECT * FROM ({cells(n, where, value)}) s WHERE NOT EXISTS (SELECT 1 FROM {mask} m WHERE {same(n)}) ORDER BY score DESC, {cols(n)} LIMIT {k})"
