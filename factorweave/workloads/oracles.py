"""DuckDB SQL for the queries: cells of the fixtures, start values, rank-1 updates written out."""

from __future__ import annotations

from itertools import product

SALES = "(SELECT l_orderkey, l_partkey, l_suppkey, l_quantity, l_discount, l_extendedprice, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
QBIN = "ceil(l_quantity / 10)::BIGINT"


def ranks(source: str, col: str) -> str:
    return f"(SELECT k, (row_number() OVER (ORDER BY k) - 1)::BIGINT AS r FROM (SELECT DISTINCT {col} AS k FROM {source} WHERE {col} IS NOT NULL))"


EVENTS = f"(SELECT u.r AS usr, y.r AS typ, hour(ts)::BIGINT AS hr, datediff('day', DATE '1970-01-01', ts::DATE)::BIGINT AS dy, value FROM events JOIN {ranks('events', 'user_id')} u ON user_id = u.k JOIN {ranks('events', 'event_type')} y ON event_type = y.k)"
WORDS = "(SELECT p_partkey AS part, unnest(string_split(p_name, ' ')) AS w FROM part)"
DW = f"(SELECT DISTINCT part AS i0, r AS i1, 1.0::DOUBLE AS v FROM {WORDS} p JOIN {ranks(WORDS + ' q', 'w')} k ON p.w = k.k)"
CELLS = {
    "T1": f"SELECT DISTINCT o_custkey AS i0, l_partkey AS i1, {QBIN} AS i2, 1.0::DOUBLE AS v FROM {SALES} s",
    "T2": "SELECT DISTINCT l_orderkey AS i0, l_partkey AS i1, round(l_discount * 100)::BIGINT AS i2, 1.0::DOUBLE AS v FROM lineitem",
    "T3": f"SELECT DISTINCT l_suppkey AS i0, l_partkey AS i1, {QBIN} AS i2, 1.0::DOUBLE AS v FROM lineitem",
    "T5": f"SELECT DISTINCT o_custkey AS i0, l_partkey AS i1, l_suppkey AS i2, {QBIN} AS i3, 1.0::DOUBLE AS v FROM {SALES} s",
    "T6": f"SELECT DISTINCT usr AS i0, typ AS i1, hr AS i2, 1.0::DOUBLE AS v FROM {EVENTS} e",
    "C6": f"SELECT DISTINCT usr AS i0, typ AS i1, hr AS i2, 1.0::DOUBLE AS v FROM {EVENTS} e WHERE usr % 5 = typ",
    "T7": f"SELECT DISTINCT usr AS i0, typ AS i1, dy AS i2, 1.0::DOUBLE AS v FROM {EVENTS} e",
    "T8": f"SELECT c_nationkey::BIGINT AS i0, k.r AS i1, {QBIN} AS i2, sum(l_extendedprice) AS v FROM {SALES} s JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN {ranks('part', 'p_type')} k ON p_type = k.k GROUP BY ALL",
}
CELLS["T4"] = f"SELECT t.i0, t.i1, d.i1 AS i2, t.i2 AS i3, 1.0::DOUBLE AS v FROM ({CELLS['T1']}) t JOIN {DW} d ON t.i1 = d.i0"


def side(cells: str, left: bool, degree: float = 0.2, mode: int = 0) -> str:
    """One source of an overlapping pair over `cells` (a table name)."""
    d = f"(SELECT k, (7919 * r + 13) % n AS p, n FROM (SELECT k, r, count(*) OVER () AS n FROM {ranks(cells, f'i{mode}')}))"
    test = f"p < ceil(round(n * {1 + degree} * 1000) / 2000)" if left else f"p >= floor(n * {1 - degree} / 2)"
    return f"SELECT c.* FROM {cells} c JOIN {d} d ON c.i{mode} = d.k WHERE {test}"


def start(idx: str, k: int, mode: int, seed: int = 0) -> str:
    return f"((7919 * {idx} + {104729 * k + 1299709 * mode + seed}) % 10007) / 10007.0::DOUBLE"


def hashed_rows(cells: str, mode: int, rank: int) -> str:
    return f"SELECT i{mode} AS idx, " + ", ".join(f"{start(f'i{mode}', k, mode)} AS f{k}" for k in range(rank)) + f" FROM (SELECT DISTINCT i{mode} FROM {cells})"


def with_(ctes: list[tuple[str, str]], final: str) -> str:
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({q})" for n, q in ctes) + "\n" + final


def als2(cells: str, order: int) -> tuple[list[tuple[str, str]], list[str]]:
    """One sweep at rank 2, the 2 x 2 systems solved in closed form; (CTEs, names of the factors (idx, f0, f1))."""
    names = [f"h{m}" for m in range(order)]
    ctes = [(names[m], hashed_rows(cells, m, 2)) for m in range(1, order)]
    for n in range(order):
        rest = [m for m in range(order) if m != n]
        joins = " ".join(f"JOIN {names[m]} b{m} ON i{m} = b{m}.idx" for m in rest)
        sums = ", ".join(f"sum(v * {' * '.join(f'b{m}.f{k}' for m in rest)}) AS p{k}" for k in range(2))
        w = ", ".join(" * ".join(f"(SELECT sum({x} * {y}) FROM {names[m]})" for m in rest) + f" AS {c}" for c, x, y in (("a", "f0", "f0"), ("b", "f0", "f1"), ("c", "f1", "f1")))
        ctes += [(f"n{n}", f"SELECT i{n} AS idx, {sums} FROM {cells} {joins} GROUP BY i{n}"), (f"w{n}", f"SELECT {w}")]
        names[n] = f"f{n}"
        ctes.append((names[n], f"SELECT idx, (p0 * c - p1 * b) / (a * c - b * b) AS f0, (p1 * a - p0 * b) / (a * c - b * b) AS f1 FROM n{n}, w{n}"))
    return ctes, names


def als1(cells: str, order: int, sweeps: int, tag: str, denominators: bool = True) -> tuple[list[tuple[str, str]], list[str]]:
    """Rank-1 updates, one CTE each; (CTEs, names of the last factors (idx, f))."""
    ctes, names = [], [""] * order
    for m in range(1, order):
        names[m] = f"{tag}_{m}_0"
        ctes.append((names[m], f"SELECT idx, f0 AS f FROM ({hashed_rows(cells, m, 1)})"))
    for s in range(1, sweeps + 1):
        for n in range(order):
            rest = [m for m in range(order) if m != n]
            joins = " ".join(f"JOIN {names[m]} b{m} ON i{m} = b{m}.idx" for m in rest)
            size = " * ".join(f"(SELECT sum(f * f) FROM {names[m]})" for m in rest)
            names = [*names]
            new = f"{tag}_{n}_{s}"
            ctes.append((new, f"SELECT i{n} AS idx, sum(v * {' * '.join(f'b{m}.f' for m in rest)}) / ({size}) AS f FROM {cells} {joins} GROUP BY i{n}"))
            names[n] = new
    return ctes, names


def model1(names: list[str]) -> str:
    """Unit rows and, as mode -1, the weight."""
    rows = [f"SELECT {n}::INTEGER AS mode, idx, round(f / sqrt((SELECT sum(f * f) FROM {x})), 6) AS value FROM {x}" for n, x in enumerate(names)]
    weight = " * ".join(f"sqrt((SELECT sum(f * f) FROM {x}))" for x in names)
    return " UNION ALL ".join([*rows, f"SELECT -1::INTEGER, 0::BIGINT, round({weight}, 6)"])


def fit1(cells: str, names: list[str], weight: str = "1.0") -> str:
    """1 - |X - M| / |X| of a rank-1 model (unscaled factors)."""
    joins = " ".join(f"LEFT JOIN {x} b{n} ON i{n} = b{n}.idx" for n, x in enumerate(names))
    inner = f"(SELECT sum(v * {' * '.join(f'coalesce(b{n}.f, 0)' for n in range(len(names)))}) FROM {cells} {joins})"
    norm = " * ".join(f"(SELECT sum(f * f) FROM {x})" for x in names)
    n2 = f"(SELECT sum(v * v) FROM {cells})"
    return f"1 - sqrt(greatest(0, {n2} - 2 * {weight} * {inner} + {weight} * {weight} * {norm})) / sqrt({n2})"


def merge1(p: list[str], q: list[str], choice: str, sweeps: int) -> tuple[list[tuple[str, str]], list[str]]:
    """Rank-1 factor-first with every block sum written out; p, q: factors of the sources (weights still in them).

    Returns CTEs and the names of the merged factors (idx, f).
    """
    order, ctes = len(p), []
    for tag, names in (("p", p), ("q", q)):
        total = " * ".join(f"sqrt((SELECT sum(f * f) FROM {x}))" for x in names)
        for n, x in enumerate(names):
            ctes.append((f"a{tag}{n}", f"SELECT idx, f / sqrt((SELECT sum(f * f) FROM {x})) * pow({total}, 1.0 / {order}) AS f FROM {x}"))
    for n in range(order):
        ctes.append((f"both{n}", f"SELECT coalesce(l.idx, r.idx) AS idx, l.f AS p, r.f AS q, CASE WHEN r.idx IS NULL THEN 'L' WHEN l.idx IS NULL THEN 'R' ELSE 'C' END AS b FROM ap{n} l FULL JOIN aq{n} r ON l.idx = r.idx"))
        sums = ", ".join(f"coalesce(sum({e}) FILTER (b = '{b}'), 0) AS {k}" for k, e, b in (("pl", "p * p", "L"), ("pc", "p * p", "C"), ("pq", "p * q", "C"), ("qc", "q * q", "C"), ("qr", "q * q", "R")))
        ctes.append((f"g{n}", f"SELECT {sums} FROM both{n}"))
    left = choice == "left"
    at = []
    for n in range(order):
        at.append(f"x{n}_0")
        ctes.append((f"x{n}_0", f"SELECT 1.0::DOUBLE AS l, {1.0 if left else 0.0}::DOUBLE AS p, {0.0 if left else 1.0}::DOUBLE AS q, 1.0::DOUBLE AS r"))

    def terms(m: int, at: list[str]) -> str:
        x = at[m]
        return (f"(SELECT g.pl * x.l AS pul, g.pc * x.p + g.pq * x.q AS puc, g.pq * x.p + g.qc * x.q AS quc, g.qr * x.r AS qur, x.l * g.pl * x.l AS ul, "
                f"x.p * (g.pc * x.p + g.pq * x.q) + x.q * (g.pq * x.p + g.qc * x.q) AS uc, x.r * g.qr * x.r AS ur FROM g{m} g, {x} x) s{m}")

    for s in range(1, sweeps + 1):
        for n in range(order):
            rest = [m for m in range(order) if m != n]
            pick = lambda kind, b, m: f"s{m}.{kind}{b.lower()}"
            blocks = list(product("LCR", repeat=len(rest)))
            term = lambda kind, bs: " * ".join(pick(kind, b, m) for m, b in zip(rest, bs))
            w = " + ".join(term("u", b) for b in blocks)
            hp = " + ".join(term("pu", b) for b in blocks if "R" not in b)
            hq = " + ".join(term("qu", b) for b in blocks if "L" not in b)
            hpc = " + ".join(t for t in (term("pu", b) for b in blocks if "R" not in b and (left or set(b) != {"C"}))) or "0"
            hqc = " + ".join(t for t in (term("qu", b) for b in blocks if "L" not in b and (not left or set(b) != {"C"}))) or "0"
            new = f"x{n}_{s}"
            ctes.append((new, f"SELECT ({hp}) / ({w}) AS l, ({hpc}) / ({w}) AS p, ({hqc}) / ({w}) AS q, ({hq}) / ({w}) AS r FROM {', '.join(terms(m, at) for m in rest)}"))
            at[n] = new
    names = []
    for n in range(order):
        names.append(f"u{n}")
        ctes.append((f"u{n}", f"SELECT idx, CASE b WHEN 'L' THEN both{n}.p * x.l WHEN 'R' THEN both{n}.q * x.r ELSE both{n}.p * x.p + both{n}.q * x.q END AS f FROM both{n}, {at[n]} x"))
    return ctes, names
