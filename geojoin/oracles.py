"""Plain SQL for the registered queries, built from the same chains: what a query returns, said a second time without Spark."""

from __future__ import annotations

from .sources.placement import REGIONS, ROW_TAGS, spread
from .workloads import CHAINS, EPS, EPSILONS, GRID, PRICES, HOMES, HOT_CELL, OVERLAPS, RIDS, ROWS, RUN_EPSILONS, RUNS, SEED, SITES, SIZE, SIZES, SPREADS, T95

_DEC = "DECIMAL(38,12)"
MBPS = [s.mbps for s in REGIONS]


def _u(seed: int, tag: str, *parts: str) -> str:
    return f"('0x' || substr(md5(concat_ws('|', '{seed}', '{tag}', {', '.join(parts)})), 1, 13))::BIGINT / 4503599627370496.0::DOUBLE"


def site_sql(table: str, key: str, m: int = 4, overlap: float = 0.5, mode: str = "default") -> str:
    own = f"floor({m}.0::DOUBLE * ({_u(42, 'tuple', repr(ROW_TAGS[table]), *ROWS[table])}))::INT"
    if mode == "unique_table":
        return f"{HOMES.get(table, 0) % m}::INT"
    if mode == "random":
        return own
    home = f"floor({m}.0::DOUBLE * ({_u(42, 'home', key)}))::INT"
    return f"CASE WHEN {_u(42, 'shared', key)} < {overlap}::DOUBLE THEN {own} ELSE {home} END"


def _rid(table: str) -> str:
    return "concat_ws('|', " + ", ".join(f"CAST({c} AS DATE)::VARCHAR" if c.endswith("date") else f"{c}::VARCHAR" for c in RIDS[table]) + ")"


class Twin:
    """The common table expressions of a chain: p rows, r weighted rows, l local and s sent site weights, k key weights, x draws."""

    def __init__(self, name: str, eps: float | None = None, m: int = 4, overlap: float = 0.5, mode: str = "default", medium: bool = False, tilt: bool = False,
                 ahead: bool = False, size: int = SIZE, mbps: list[float] | None = None, cell: float | None = None) -> None:
        self.name, self.eps, self.tilt, self.n, self.size, self.mbps, self.cell = name, eps, tilt, len(CHAINS[name]), size, mbps or MBPS, cell
        self.ahead = [max(1, int(size * 0.5 * b / sum(self.mbps))) for b in self.mbps] if ahead else None
        self.ctes: list[str] = []
        for i, (table, ik, ok, values) in enumerate(CHAINS[name]):
            cond = " AND ".join(f"{c} IS NOT NULL" for c in (ik, ok) if c) + (" AND p_type = 'MEDIUM'" if medium and table == "part" else "")
            extra = "".join(f", {v}" for v in values)
            self.ctes.append(
                f"p{i} AS (SELECT {ik or 'NULL'}::BIGINT AS ik, {ok or 'NULL'}::BIGINT AS ok, {_rid(table)} AS rid, {site_sql(table, ik or ok, m, overlap, mode)} AS site{extra} FROM {table} WHERE {cond})"
            )
        for i in range(self.n - 1, -1, -1):
            if i == self.n - 1:
                self.ctes.append(f"r{i} AS (SELECT *, 1::{_DEC} AS w FROM p{i})")
            else:
                self.ctes.append(f"r{i} AS (SELECT p{i}.*, k{i + 1}.w FROM p{i} JOIN k{i + 1} ON p{i}.ok = k{i + 1}.k)")
            if i:
                self.ctes.append(f"l{i} AS (SELECT site, ik AS k, sum(w)::{_DEC} AS w FROM r{i} GROUP BY ALL)")
                self.ctes.append(f"s{i} AS ({self.sent(i, f'poisson{i}') if eps is not None else f'SELECT * FROM l{i}'})")
                self.ctes.append(f"k{i} AS (SELECT k, sum(w)::{_DEC} AS w FROM s{i} GROUP BY k)")

    def sent(self, i: int, tag: str, name: str = "w") -> str:
        c = f"{self.eps * self.eps}::DOUBLE"
        p = f"w::DOUBLE * w::DOUBLE / (w::DOUBLE * w::DOUBLE + {c})"
        return f"SELECT site, k, (w::DOUBLE + {c} / w::DOUBLE)::{_DEC} AS {name} FROM l{i} WHERE {_u(SEED, tag, 'site', 'k')} < {p}"

    def cumulative(self, rows: str, group: str, order: str) -> str:
        return (
            f"SELECT *, coalesce((sum(w) OVER (PARTITION BY {group} ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING))::DOUBLE, 0::DOUBLE) "
            f"/ (sum(w) OVER (PARTITION BY {group}))::DOUBLE AS lo FROM {rows}"
        )

    def first(self, size: int | None = None) -> Twin:
        size = size or self.size
        values = "".join(f", t.{v}" for v in CHAINS[self.name][0][3])
        u = _u(SEED, "first", "draw_id")
        self.ctes += [
            f"b0 AS (SELECT *, floor(16.0::DOUBLE * ({_u(SEED, 'bucket', 'rid')}))::INT AS bucket FROM r0)",
            "c0 AS (SELECT site, bucket, sum(w) AS w FROM b0 GROUP BY ALL)",
            "c1 AS (SELECT site, bucket, coalesce((sum(w) OVER o)::DOUBLE - w::DOUBLE, 0) AS lo, (sum(w) OVER ())::DOUBLE AS total FROM c0 "
            "WINDOW o AS (ORDER BY site, bucket ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))",
            f"d0 AS (SELECT d.draw_id, c.site, c.bucket, {_u(SEED, 'row0', 'd.draw_id')} AS u FROM (SELECT draw_id, ({u}) * (SELECT sum(w)::DOUBLE FROM c0) AS pos FROM range({size}) t(draw_id)) d ASOF JOIN c1 c ON d.pos >= c.lo)",
            f"t0 AS ({self.cumulative('b0', 'site, bucket', 'rid')})",
            f"x0 AS (SELECT e.draw_id, t.ok, t.site AS site_0, t.rid AS rid_0{values} FROM d0 e ASOF JOIN t0 t ON e.site = t.site AND e.bucket = t.bucket AND e.u >= t.lo)",
        ]
        return self

    def split(self, i: int) -> Twin:
        shares = f"s{i}"
        if self.tilt:
            at = f"list_value({', '.join(f'{b / sum(self.mbps)}::DOUBLE' for b in self.mbps)})[site + 1]"
            self.ctes += [
                f"q{i} AS (SELECT ok AS k, count(*) AS n FROM x{i - 1} GROUP BY ok)",
                f"h{i} AS (SELECT site, sum(n * (s.w::DOUBLE / g.total)) AS part FROM s{i} s JOIN q{i} USING (k) JOIN (SELECT k, sum(w)::DOUBLE AS total FROM s{i} GROUP BY k) g USING (k) GROUP BY site)",
                f"th{i} AS (SELECT site, {at} / (part / (SELECT sum(part) FROM h{i})) AS scale FROM h{i})",
                f"sh{i} AS (SELECT site, k, CASE WHEN sum(t) OVER (PARTITION BY k) <= 0 THEN w::DOUBLE ELSE t END AS w FROM (SELECT s.site, k, s.w, s.w::DOUBLE * coalesce(scale, 0) AS t FROM s{i} s LEFT JOIN th{i} USING (site)))",
            ]
            shares = f"(SELECT * FROM sh{i} WHERE w > 0)"
        self.ctes += [
            f"z{i} AS ({self.cumulative(shares, 'k', 'site')})",
            f"y{i} AS (SELECT f.* EXCLUDE (u), z.k, z.site FROM (SELECT *, {_u(SEED, f'site{i}', 'draw_id')} AS u FROM x{i - 1}) f ASOF JOIN z{i} z ON f.ok = z.k AND f.u >= z.lo)",
        ]
        return self

    def buffer(self, i: int, tag: str, each: list[int]) -> Twin:
        """Draws made ahead (buf), served requests (srv) and those left open (shf)."""
        values = "".join(f", t.{v}" for v in CHAINS[self.name][i][3])
        most = f"list_value({', '.join(map(str, each))})[site + 1]"
        carried = "".join(f", b.{v}" for v in CHAINS[self.name][i][3])
        self.ctes += [
            f"ab{i} AS (SELECT *, {_CELLS.format(_u(SEED, 'bucket', 'rid'))} AS bucket FROM r{i})",
            f"ac{i} AS ({self.cumulative(f'(SELECT site, bucket, sum(w) AS w FROM ab{i} GROUP BY ALL)', 'site', 'bucket')})",
            f"ad{i} AS (SELECT site, seq, {_u(SEED, f'{tag}_cell', 'site', 'seq')} AS u FROM range({max(each)}) r(seq), (SELECT DISTINCT site FROM ac{i}) WHERE seq < {most})",
            f"ae{i} AS (SELECT d.site, d.seq, c.bucket FROM ad{i} d ASOF JOIN ac{i} c ON d.site = c.site AND d.u >= c.lo)",
            f"at{i} AS ({self.cumulative(f'ab{i}', 'site, bucket', 'rid')})",
            f"af{i} AS (SELECT *, {_u(SEED, f'{tag}_row', 'site', 'seq')} AS u FROM ae{i})",
            f"buf{i} AS (SELECT f.site, t.ik AS k, f.seq, t.ok, t.rid{values} FROM af{i} f ASOF JOIN at{i} t ON f.site = t.site AND f.bucket = t.bucket AND f.u >= t.lo)",
            f"br{i} AS (SELECT *, row_number() OVER (PARTITION BY site, k ORDER BY {_u(SEED, 'perm', 'seq')}) AS rk FROM buf{i})",
            f"qr{i} AS (SELECT *, row_number() OVER (PARTITION BY site, k ORDER BY {_u(SEED, 'pair', 'draw_id')}) AS rk FROM y{i})",
            f"srv{i} AS (SELECT q.* EXCLUDE (ok, rk), b.ok, b.rid{carried} FROM qr{i} q JOIN br{i} b ON q.site = b.site AND q.k = b.k AND q.rk = b.rk)",
            f"shf{i} AS (SELECT * FROM y{i} WHERE draw_id NOT IN (SELECT draw_id FROM srv{i}))",
        ]
        return self

    def next(self, i: int) -> Twin:
        self.split(i)
        values = "".join(f", t.{v}" for v in CHAINS[self.name][i][3])
        asked, group, rows, on = f"y{i}", "site, ik", f"r{i}", "e.site = t.site AND e.k = t.ik"
        if self.ahead:
            self.buffer(i, f"ahead{i}", self.ahead)
            asked = f"shf{i}"
        if self.cell:
            self.ctes += [
                f"hk{i} AS (SELECT site, k, ceil(w::DOUBLE / {self.cell}::DOUBLE)::BIGINT AS cells FROM s{i} WHERE w > {self.cell})",
                f"rb{i} AS (SELECT r.*, cells, coalesce(floor(cells::DOUBLE * ({_u(SEED, 'bucket', 'rid')}))::INT, 0) AS bucket FROM r{i} r LEFT JOIN hk{i} h ON r.site = h.site AND r.ik = h.k)",
                f"hc{i} AS ({self.cumulative(f'(SELECT site, ik AS k, bucket, sum(w) AS w FROM rb{i} WHERE cells IS NOT NULL GROUP BY ALL)', 'site, k', 'bucket')})",
                f"yb{i} AS (SELECT a.* EXCLUDE (u), c.bucket FROM (SELECT *, {_u(SEED, f'bucket{i}', 'draw_id')} AS u FROM {asked}) a ASOF JOIN hc{i} c ON a.site = c.site AND a.k = c.k AND a.u >= c.lo "
                f"UNION ALL SELECT a.*, 0 FROM {asked} a WHERE NOT EXISTS (SELECT 1 FROM hk{i} h WHERE h.site = a.site AND h.k = a.k))",
            ]
            asked, group, rows, on = f"yb{i}", "site, ik, bucket", f"rb{i}", on + " AND e.bucket = t.bucket"
        drop = "ok, k, site, u" + ", bucket" * bool(self.cell)
        served = f" UNION ALL BY NAME SELECT * EXCLUDE (k, site, rid), site AS site_{i}, rid AS rid_{i} FROM srv{i}" if self.ahead else ""
        self.ctes += [
            f"t{i} AS ({self.cumulative(rows, group, 'rid')})",
            f"e{i} AS (SELECT *, {_u(SEED, f'row{i}', 'draw_id')} AS u FROM {asked})",
            f"x{i} AS (SELECT e.* EXCLUDE ({drop}), t.ok, t.site AS site_{i}, t.rid AS rid_{i}{values} FROM e{i} e ASOF JOIN t{i} t ON {on} AND e.u >= t.lo{served})",
        ]
        return self

    def all(self) -> Twin:
        self.first()
        for i in range(1, self.n):
            self.next(i)
        return self

    def values(self) -> list[str]:
        return [v for t in CHAINS[self.name] for v in t[3]]

    def sql(self, body: str) -> str:
        return "WITH " + ",\n".join(self.ctes) + "\n" + body

    def sample(self, where: str = "") -> str:
        cols = ["draw_id"] + [f"round({v}::DOUBLE, 6) AS {v}" for v in self.values()] + [f"site_{i}, rid_{i}" for i in range(self.n)]
        return self.all().sql(f"SELECT {', '.join(cols)} FROM x{self.n - 1} {where}")

    def joined(self) -> str:
        on = " ".join(f"JOIN p{i} ON p{i - 1}.ok = p{i}.ik" for i in range(1, self.n))
        return f"p0 {on}"

    def join_columns(self) -> str:
        return ", ".join([f"round({v}::DOUBLE, 6) AS {v}" for v in self.values()] + [f"p{i}.rid AS rid_{i}" for i in range(self.n)])

    def full(self) -> str:
        return self.sql(f"SELECT {self.join_columns()} FROM {self.joined()}")


def _keys(name: str, i: int) -> str:
    return Twin(name).sql(f"SELECT k AS key, round(w::DOUBLE, 6) AS w FROM k{i}")


def _size(name: str) -> str:
    t = Twin(name)
    return t.sql(f"SELECT count(*)::DOUBLE AS join_size FROM {t.joined()}")


def _approx_size(name: str) -> str:
    return Twin(name, EPS).sql("SELECT round(sum(w)::DOUBLE, 4) AS size_est FROM r0")


def _placement(**how) -> str:
    parts = [
        f"SELECT '{t}' AS tbl, {site_sql(t, ik or ok, **how)} AS site, count(*) AS n_rows, count(DISTINCT {ik or ok}) AS n_keys FROM {t} GROUP BY ALL" for t, ik, ok, _ in CHAINS["q1"]
    ]
    return " UNION ALL ".join(parts)


def _theta(mode: str) -> str:
    at = f"list_value({', '.join(f'{b / sum(MBPS)}::DOUBLE' for b in MBPS)})[site + 1]"
    w = f"w::DOUBLE * ({at} / 0.25::DOUBLE)" if mode == "tilt" else at
    return Twin("q1").sql(f"SELECT k AS key, site, round(t / sum(t) OVER (PARTITION BY k), 9) AS share FROM (SELECT k, site, {w} AS t FROM s1)")


_CELLS = "floor(16.0::DOUBLE * ({}))::INT"


def _prefetch(body: str) -> str:
    return Twin("q1").first().split(1).buffer(1, "ahead1", [200] * 4).sql(body)


def _error(name: str, col: str, medium: bool) -> str:
    t = Twin(name, medium=medium).all()
    ids = " , ".join(f"p{i}.rid" for i in range(t.n))
    t.ctes += [
        f"full_ AS (SELECT {col}::DOUBLE AS v, {', '.join(f'p{i}.rid AS rid_{i}' for i in range(t.n))} FROM {t.joined()})",
        f"row_ AS (SELECT v FROM full_ ORDER BY {_u(SEED, 'rows', *(f'rid_{i}' for i in range(t.n)))}, {', '.join(f'rid_{i}' for i in range(t.n))} LIMIT {SIZE})",
        f"e AS (SELECT 'rowsample' AS method, avg(v) AS a, quantile_cont(v, 0.9) AS q FROM row_ UNION ALL SELECT 'exact', avg({col}::DOUBLE), quantile_cont({col}::DOUBLE, 0.9) FROM x{t.n - 1})",
        "tr AS (SELECT avg(v) AS a, quantile_cont(v, 0.9) AS q FROM full_)",
    ]
    del ids
    part = lambda a, c: (
        f"SELECT '{a}' AS agg, method, round(tr.{c}, 6) AS truth, round(e.{c}, 6) AS estimate, round(100 * abs(e.{c} - tr.{c}) / abs(tr.{c}), 6) AS pct_error FROM e, tr"
    )
    return t.sql(part("avg", "a") + " UNION ALL " + part("p90", "q"))


def _widths(name: str) -> list[int]:
    return [8 * ((ik is not None) + (ok is not None) + len(RIDS[t]) + len(values)) for t, ik, ok, values in CHAINS[name]]


def _entries_full(name: str, **how) -> str:
    rows = " UNION ALL ".join(f"SELECT 1 AS step, site, count(*) * {w} AS b FROM p{i} GROUP BY ALL" for i, w in enumerate(_widths(name)))
    return Twin(name, **how).sql(f"SELECT 'full' AS method, * FROM ({rows})")


def _entries_sampler(name: str, method: str, eps: float | None = None, tilt: bool = False, ahead: bool = False, **how) -> str:
    t, width = Twin(name, eps, tilt=tilt, ahead=ahead, **how).all(), _widths(name)
    n, last, parts = t.n, f"x{t.n - 1}", []
    for at, i in enumerate(range(n - 1, 0, -1)):
        parts.append(f"SELECT {2 * at + 1} AS step, site, count(*) * 16 AS b FROM s{i} GROUP BY ALL")
        parts.append(f"SELECT {2 * at + 2}, site, n * 16 FROM (SELECT DISTINCT site FROM p{i - 1}), (SELECT count(*) AS n FROM k{i})")
    parts.append(f"SELECT {2 * n}, site, 8 FROM (SELECT DISTINCT site FROM r0)")
    for i in range(n):
        step = 2 * n + 2 * i + 1
        parts.append(f"SELECT {step}, site_{i}, count(*) * {width[i]} FROM {last} GROUP BY ALL")
        if i and ahead:
            parts.append(f"SELECT 0, site, count(*) * {width[i]} FROM buf{i} GROUP BY ALL")
            parts.append(f"SELECT {step}, site, -count(*) * {width[i]} FROM srv{i} GROUP BY ALL")
            parts.append(f"SELECT {step - 1}, site, count(DISTINCT rid_{i - 1}) * 16 FROM shf{i} GROUP BY ALL")
        elif i:
            parts.append(f"SELECT {step - 1}, site_{i}, count(DISTINCT rid_{i - 1}) * 16 FROM {last} GROUP BY ALL")
    return t.sql(f"SELECT '{method}' AS method, * FROM ({' UNION ALL '.join(parts)})")


def _entries_bloom(name: str, **how) -> str:
    t, width, parts = Twin(name, **how), _widths(name), []
    half = lambda tag, k: f"('0x' || substr(md5(concat_ws('|', '{tag}', {k})), 1, 13))::BIGINT"
    for i in range(t.n):
        for side in ["ik"] * bool(i) + ["ok"] * (i < t.n - 1):
            f = f"f{side}{i}"
            t.ctes += [
                f"{f}n AS (SELECT greatest(64, ceil(-count(DISTINCT {side}) * ln(0.01::DOUBLE) / (ln(2::DOUBLE) * ln(2::DOUBLE))))::BIGINT AS bits, count(DISTINCT {side}) AS n FROM p{i})",
                f"{f}b AS (SELECT bits, greatest(1, round(bits::DOUBLE / greatest(n, 1) * ln(2::DOUBLE)))::BIGINT AS k FROM {f}n)",
                f"{f} AS (SELECT DISTINCT ({half('a', side)} % bits + ({half('b', side)} % (bits - 1) + 1) * j) % bits AS pos FROM (SELECT DISTINCT {side} FROM p{i}), {f}b, unnest(range(k)) r(j))",
            ]
    for i in range(t.n):
        conds = []
        for side, other, far in [("ik", i - 1, "ok")] * bool(i) + [("ok", i + 1, "ik")] * (i < t.n - 1):
            f, g = f"f{far}{other}", f"g{side}{i}"
            at = f"({half('a', side)} % bits + ({half('b', side)} % (bits - 1) + 1) * j) % bits"
            t.ctes.append(f"{g} AS (SELECT {side} FROM (SELECT {side}, k, {at} AS pos FROM (SELECT DISTINCT {side} FROM p{i}), {f}b, unnest(range(k)) r(j)) JOIN {f} USING (pos) GROUP BY {side}, k HAVING count(*) >= k)")
            conds.append(f"{side} IN (SELECT {side} FROM {g})")
            parts.append(f"SELECT 1 AS step, site, bits // 8 + 1 AS b FROM (SELECT DISTINCT site FROM p{i}), f{side}{i}b")
            parts.append(f"SELECT 2, site, bits // 8 + 1 FROM (SELECT DISTINCT site FROM p{other}), f{side}{i}b")
        parts.append(f"SELECT 3, site, count(*) * {width[i]} FROM p{i} WHERE {' AND '.join(conds)} GROUP BY ALL")
    return t.sql(f"SELECT 'bloom' AS method, * FROM ({' UNION ALL '.join(parts)})")


def _costs(entries: list[str], mbps: list[float], home: int | None = 0) -> str:
    """(method, seconds, n_bytes) of ledger entries, each a whole statement."""
    at = f"list_value({', '.join(f'{float(b)}::DOUBLE' for b in mbps)})[site + 1]"
    wan = f"FILTER (site <> {home})" if home is not None else ""
    rows = " UNION ALL ".join(f"SELECT method, step, site, b FROM ({x})" for x in entries)
    return (
        f"SELECT method, round(greatest(own, ahead), 6) AS seconds, n_bytes FROM (SELECT method, sum(CASE WHEN step > 0 THEN s ELSE 0 END) AS own, coalesce(max(CASE WHEN step = 0 THEN s END), 0) AS ahead, sum(v)::BIGINT AS n_bytes "
        f"FROM (SELECT method, step, max(s) AS s, sum(v) AS v FROM (SELECT method, step, site, sum(b * 8 / ({at} * 1e6)) AS s, coalesce(sum(b) {wan}, 0) AS v FROM ({rows}) GROUP BY ALL) GROUP BY ALL) GROUP BY method)"
    )


def _both(name: str, eps: float = EPS, **how) -> list[str]:
    return [_entries_full(name, **{k: v for k, v in how.items() if k not in ("size", "mbps")}), _entries_sampler(name, "exact", **how),
            _entries_sampler(name, "optimised", eps, True, True, **how)]


def _sweep(points: list[tuple[float, str]]) -> str:
    return " UNION ALL ".join(f"SELECT {float(x)}::DOUBLE AS parameter, * FROM ({q})" for x, q in points)


def _by_size(name: str) -> str:
    return _sweep([(n, _costs([*_both(name, size=n), _entries_bloom(name)], MBPS)) for n in SIZES])


def _ablation() -> str:
    kinds = {"opt": (EPS, True, True), "opt_only_prefetch": (None, False, True), "opt_only_hetero": (None, True, False), "opt_only_weights": (EPS, False, False), "opt_all_off": (None, False, False)}
    return _costs([_entries_sampler("q1", k, *v) for k, v in kinds.items()], MBPS)


def _runs(name: str, medium: bool = False) -> list[tuple[str, str]]:
    """Samples of RUNS runs in one: x of the exact and of the optimised method."""
    return [("exact", Twin(name, medium=medium, size=RUNS * SIZE).all()), ("optimised", Twin(name, EPS, medium=medium, tilt=True, ahead=True, size=RUNS * SIZE).all())]


def _key_runs(name: str, eps: tuple[float, ...] = ()) -> str:
    parts = []
    for method, t in [(str(e), Twin(name, e, tilt=True, ahead=True, size=RUNS * SIZE).all()) for e in eps] or _runs(name):
        exact = Twin(name)
        cell = _u(SEED, "cell", "rid")
        expected = exact.sql(f"SELECT floor(64.0::DOUBLE * ({cell}))::INT AS cell, {SIZE}::DOUBLE * sum(w)::DOUBLE / (SELECT sum(w)::DOUBLE FROM r0) AS e FROM r0 GROUP BY ALL")
        got = t.sql(f"SELECT draw_id // {SIZE} AS run, floor(64.0::DOUBLE * ({_u(SEED, 'cell', 'rid_0')}))::INT AS cell, count(*) AS o FROM x{t.n - 1} GROUP BY ALL")
        parts.append(
            f"SELECT '{method}' AS method, run, round(sum((coalesce(o, 0) - e) * (coalesce(o, 0) - e) / e), 4) AS chi2, count(*) - 1 AS df "
            f"FROM (SELECT r.run, x.cell, x.e FROM range({RUNS}) r(run), ({expected}) x) LEFT JOIN ({got}) USING (run, cell) GROUP BY run"
        )
    return " UNION ALL ".join(parts)


def _error_runs(name: str, col: str, medium: bool) -> str:
    parts = []
    for method, t in _runs(name, medium):
        parts.append(t.sql(f"SELECT '{method}' AS method, draw_id // {SIZE} AS run, avg({col}::DOUBLE) AS a, quantile_cont({col}::DOUBLE, 0.9) AS q FROM x{t.n - 1} GROUP BY ALL"))
    t = Twin(name, medium=medium)
    t.ctes.append(f"full_ AS (SELECT {col}::DOUBLE AS v, {', '.join(f'p{i}.rid AS rid_{i}' for i in range(t.n))} FROM {t.joined()})")
    ids = ", ".join(f"rid_{i}" for i in range(t.n))
    for r in range(RUNS):
        parts.append(t.sql(f"SELECT 'rowsample' AS method, {r} AS run, avg(v) AS a, quantile_cont(v, 0.9) AS q FROM (SELECT v FROM full_ ORDER BY {_u(SEED + r, 'rows', *ids.split(', '))}, {ids} LIMIT {SIZE})"))
    truth = t.sql("SELECT avg(v) AS ta, quantile_cont(v, 0.9) AS tq FROM full_")
    rows = " UNION ALL ".join(f"SELECT * FROM ({x})" for x in parts)
    one = lambda agg, c: f"SELECT method, '{agg}' AS agg, 100 * abs({c} - t{c}) / abs(t{c}) AS err FROM ({rows}), ({truth})"
    return f"SELECT method, agg, round(avg(err), 6) AS pct_error, round({T95}::DOUBLE * stddev_samp(err) / sqrt({RUNS}::DOUBLE), 6) AS half_width FROM ({one('avg', 'a')} UNION ALL {one('p90', 'q')}) GROUP BY method, agg"


def _ledger_q1() -> str:
    t = Twin("q1")
    width = {0: 8 * 2, 1: 8 * 3, 2: 8 * 7}
    parts = [f"SELECT 'full' AS method, 'tables' AS phase, '{tab}' AS tbl, site, count(*) AS n_rows, count(*) * {width[i]} AS n_bytes FROM p{i} GROUP BY ALL" for i, (tab, *_) in enumerate(CHAINS["q1"])]
    for i in (2, 1):
        tab, left = CHAINS["q1"][i][0], CHAINS["q1"][i - 1][0]
        parts.append(f"SELECT 'exact', 'weights_up', '{tab}', site, count(*), count(*) * 16 FROM s{i} GROUP BY ALL")
        parts.append(f"SELECT 'exact', 'weights_down', '{left}', site, n, n * 16 FROM (SELECT DISTINCT site FROM p{i - 1}), (SELECT count(*) AS n FROM k{i})")
    parts.append("SELECT 'exact', 'totals', 'customer', site, 1, 8 FROM (SELECT DISTINCT site FROM r0)")
    return t.sql(" UNION ALL ".join(parts))


def _ledger_rollup() -> str:
    t = Twin("q1")
    width = {0: 8 * 2, 1: 8 * 3, 2: 8 * 7}
    rows = " UNION ALL ".join(f"SELECT 'full' AS method, 'tables' AS phase, site, count(*) AS c, count(*) * {width[i]} AS b FROM p{i} GROUP BY ALL" for i in range(3))
    return t.sql(f"SELECT coalesce(method, '*') AS method, coalesce(phase, '*') AS phase, coalesce(site, -1) AS site, sum(c)::BIGINT AS n_rows, sum(b)::BIGINT AS n_bytes FROM ({rows}) GROUP BY ROLLUP (method, phase, site)")


def _chi(body: str, name: str = "q1") -> str:
    t = Twin(name).all()
    t.ctes += [
        f"ex AS (SELECT rid AS k, {SIZE}::DOUBLE * sum(w)::DOUBLE / (SELECT sum(w)::DOUBLE FROM r0) AS expected FROM r0 GROUP BY rid)",
        "ob AS (SELECT rid_0 AS k, count(*) AS observed FROM x2 GROUP BY rid_0)",
        "cells AS (SELECT CASE WHEN expected >= 1 THEN k ELSE '*' END AS cell, sum(coalesce(observed, 0))::BIGINT AS observed, sum(expected) AS expected FROM ex LEFT JOIN ob USING (k) GROUP BY ALL)",
    ]
    return t.sql(body)


def _independence() -> str:
    t = Twin("q1").all()
    t.ctes += [
        "b AS (SELECT draw_id, (l_extendedprice > 50000)::INT AS b FROM x2)",
        "pr AS (SELECT x.b AS b, y.b AS c, count(*)::DOUBLE AS n FROM b x JOIN b y ON y.draw_id = x.draw_id + 1 GROUP BY ALL)",
        "g AS (SELECT r.b, c.c, r.n * c.n / (SELECT sum(n) FROM pr) AS e, coalesce(pr.n, 0) AS o FROM (SELECT b, sum(n) AS n FROM pr GROUP BY b) r CROSS JOIN (SELECT c, sum(n) AS n FROM pr GROUP BY c) c LEFT JOIN pr ON pr.b = r.b AND pr.c = c.c)",
    ]
    return t.sql("SELECT round(sum((o - e) * (o - e) / e), 6) AS chi2, ((count(DISTINCT b) - 1) * (count(DISTINCT c) - 1))::BIGINT AS df FROM g")


def _delta() -> str:
    return """
WITH l AS (SELECT l_orderkey, count(*) AS w FROM lineitem
           WHERE NOT (l_linenumber = 1 AND l_orderkey <= 100 AND l_shipdate < (SELECT max(l_shipdate) FROM lineitem) - INTERVAL 30 DAYS) GROUP BY l_orderkey)
SELECT o_custkey AS key, round(sum(w)::DOUBLE, 6) AS w FROM orders JOIN l ON o_orderkey = l_orderkey GROUP BY o_custkey"""


_TUPLES = f"SELECT round(sum((coalesce(o, 0) - e) * (coalesce(o, 0) - e) / e), 4) AS chi2, count(*) - 1 AS df FROM (SELECT p0.rid AS a, p1.rid AS b, {SIZE}::DOUBLE * count(*) / (SELECT count(*) FROM p0 JOIN p1 ON p0.ok = p1.ik) AS e FROM p0 JOIN p1 ON p0.ok = p1.ik GROUP BY ALL) LEFT JOIN (SELECT rid_0 AS a, rid_1 AS b, count(*) AS o FROM x1 GROUP BY ALL) USING (a, b)"
_CDF = f"g AS (SELECT unnest([{', '.join(map(str, GRID))}])::DOUBLE AS x), cdf AS (SELECT site, x, count(*) FILTER (p_size <= x) / count(*)::DOUBLE AS f FROM p0, g GROUP BY site, x)"


def _cdf(body: str) -> str:
    t = Twin("q4")
    t.ctes.append(_CDF)
    return t.sql(body)


def _estimate() -> str:
    t = Twin("q1").all()
    z = 1.959963984540054
    return t.sql(
        f"SELECT site_2, round(t * p, 4) AS est, round(t * p - t * {z}::DOUBLE * sqrt(p * (1 - p) / {SIZE}), 4) AS lo, round(t * p + t * {z}::DOUBLE * sqrt(p * (1 - p) / {SIZE}), 4) AS hi "
        f"FROM (SELECT site_2, count(*)::DOUBLE / {SIZE} AS p, (SELECT sum(w)::DOUBLE FROM r0) AS t FROM x2 GROUP BY site_2)"
    )


def _estimates(agg: str) -> str:
    """Sum, mean or 90th percentile of the price over the join from a sample of it, with the interval's ends."""
    t, z = Twin("q1").all(), 1.959963984540054
    v, n = "l_extendedprice::DOUBLE", f"{SIZE}::DOUBLE"
    total = "(SELECT sum(w)::DOUBLE FROM r0)"
    est, half = {
        "sum": (f"{total} * avg({v})", f"{total} * {z}::DOUBLE * sqrt(greatest(sum({v} * {v}) / {n} - (sum({v}) / {n}) * (sum({v}) / {n}), 0) / {n})"),
        "avg": (f"avg({v})", f"{z}::DOUBLE * stddev_samp({v}) / sqrt({n})"),
        "quantile": (None, None),
    }[agg]
    if agg == "quantile":
        q = lambda x: f"round(quantile_cont({v}, {x!r}), 3)"
        d = z * (0.9 * (1 - 0.9) / SIZE) ** 0.5
        return t.sql(f"SELECT {q(0.9)} AS est, {q(0.9 - d)} AS lo, {q(0.9 + d)} AS hi FROM x2")
    return t.sql(f"SELECT round({est}, 3) AS est, round({est} - {half}, 3) AS lo, round({est} + {half}, 3) AS hi FROM x2")


def _countmin() -> str:
    t = Twin("q1")
    t.ctes += [
        f"at0 AS (SELECT k, w, row_, floor(2048.0::DOUBLE * ({_u(SEED, 'cms', 'row_', 'k')}))::INT AS col FROM k2, range(3) r(row_))",
        "sk AS (SELECT row_, col, sum(w) AS w FROM at0 GROUP BY ALL)",
    ]
    return t.sql("SELECT k AS key, round(any_value(at0.w)::DOUBLE, 6) AS w, round(min(sk.w)::DOUBLE, 6) AS w_est FROM at0 JOIN sk USING (row_, col) GROUP BY k")


def _semijoin() -> str:
    t = Twin("q1")
    return t.sql(" UNION ALL ".join(f"SELECT '{tab}' AS tbl, count(DISTINCT p{i}.rid) AS kept FROM {t.joined()}" for i, (tab, *_) in enumerate(CHAINS["q1"])))


def _sample_then_join() -> str:
    t = Twin("q1")
    cond = " AND ".join(f"{_u(SEED, f'table{i}', f'p{i}.rid')} < 0.3::DOUBLE" for i in range(3))
    return t.sql(f"SELECT {t.join_columns()} FROM {t.joined()} WHERE {cond}")


def _rows_q4(tail: str) -> str:
    t = Twin("q4", medium=True)
    return t.sql(f"SELECT {t.join_columns()} FROM {t.joined()} {tail.format(u=_u(SEED, 'rows', 'p0.rid', 'p1.rid'))}")


_SIZE_ERROR = "SELECT site, eps, round(sum(p), 4) AS n_expected, round(avg(sqrt(w * w * (1 - p) / p)), 6) AS avg_se FROM (SELECT site, eps, w::DOUBLE AS w, w::DOUBLE * w::DOUBLE / (w::DOUBLE * w::DOUBLE + eps * eps) AS p FROM s2, (SELECT unnest([0.25, 0.5, 1, 2, 4, 10])::DOUBLE AS eps)) GROUP BY ALL"
_P = f"w::DOUBLE * w::DOUBLE / (w::DOUBLE * w::DOUBLE + {EPS * EPS}::DOUBLE)"
_FIG2 = """
SELECT 'T3' AS tbl, s_suppkey::VARCHAR AS key, 1::DOUBLE AS w FROM supplier WHERE s_nationkey IS NOT NULL UNION ALL
SELECT 'T2', n_nationkey::VARCHAR, count(*)::DOUBLE FROM nation JOIN supplier ON n_nationkey = s_nationkey WHERE n_regionkey IS NOT NULL GROUP BY n_nationkey UNION ALL
SELECT 'T1', r_regionkey::VARCHAR, count(*)::DOUBLE FROM region JOIN nation ON r_regionkey = n_regionkey JOIN supplier ON n_nationkey = s_nationkey GROUP BY r_regionkey"""


def _fmt(start: str) -> str:
    return f"strftime({start}, '%Y-%m-%d %H:%M:%S')"


_SESSION = f"""
WITH e AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER o + INTERVAL 30 MINUTES THEN 0 ELSE 1 END AS new FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM e)
SELECT {_fmt("min(ts)")} AS start, user_id AS key, count(*)::DOUBLE AS w FROM s GROUP BY user_id, n"""

_SPLIT_FIRST = (
    "SELECT d.draw_id, c.site FROM (SELECT draw_id, ("
    + _u(SEED, "first", "draw_id")
    + f") * (SELECT sum(w)::DOUBLE FROM r0) AS pos FROM range({SIZE}) t(draw_id)) d ASOF JOIN (SELECT site, (sum(w) OVER (ORDER BY site))::DOUBLE - w::DOUBLE AS lo FROM (SELECT site, sum(w) AS w FROM r0 GROUP BY site)) c ON d.pos >= c.lo"
)
_LINKS = ", ".join(f"({k}, {b}::DOUBLE)" for k, b in enumerate(MBPS))
_OPTIMAL = f"""
WITH l(site, b) AS (VALUES {_LINKS}), c AS (SELECT count(l_extendedprice) AS c FROM lineitem), i AS (SELECT site, b, c * b / sum(b) OVER () AS x FROM l, c),
j AS (SELECT *, floor(x) AS n, row_number() OVER (ORDER BY floor(x) - x, site) AS r FROM i)
SELECT site::INT AS site, (n + (r <= (SELECT c FROM c) - (SELECT sum(n) FROM j))::INT)::BIGINT AS n FROM j"""
_MAKESPAN = f"""
SELECT 'optimal' AS method, round(max(n * 8.0::DOUBLE * 8 / (b * 1e6)), 9) AS seconds FROM ({_OPTIMAL}) JOIN (VALUES {_LINKS}) v(site, b) USING (site)
UNION ALL SELECT 'equal', round(max(n / 4.0::DOUBLE * 8 * 8 / (b * 1e6)), 9) FROM (VALUES {_LINKS}) v(site, b), (SELECT count(l_extendedprice) AS n FROM lineitem)"""

_SHIFT = f"""
WITH p AS (SELECT l_quantity > 25 AS s, l_extendedprice AS v FROM lineitem WHERE l_quantity IS NOT NULL AND l_extendedprice IS NOT NULL),
f AS (SELECT x, count(*) FILTER (NOT s AND v <= x) / (count(*) FILTER (NOT s))::DOUBLE - count(*) FILTER (s AND v <= x) / (count(*) FILTER (s))::DOUBLE AS d FROM p, (SELECT unnest({PRICES})::DOUBLE AS x) GROUP BY x)
SELECT round(least(0.5::DOUBLE, 0.1::DOUBLE / max(abs(d))), 6) AS alpha FROM f"""

ORACLES = {
    "weights_fig2": _FIG2,
    "weights_q1_lineitem": _keys("q1", 2), "weights_q1_orders": _keys("q1", 1), "weights_q2_orders": _keys("q2", 3), "weights_q2_customer": _keys("q2", 2),
    "weights_q2_supplier": _keys("q2", 1), "weights_q3": _keys("q3", 1), "weights_q4": _keys("q4", 1),
    **{f"join_size_{q}": _size(q) for q in CHAINS}, **{f"approx_size_{q}": _approx_size(q) for q in ("q1", "q2", "q3", "q4")},
    "placement_default": _placement(), "placement_disjoint": _placement(overlap=0.0), "placement_shared": _placement(overlap=1.0),
    "placement_unique": _placement(mode="unique_table"), "placement_random": _placement(mode="random"),
    "site_weights_q1": Twin("q1").sql("SELECT site, k AS key, round(w::DOUBLE, 6) AS w FROM s2"),
    "site_totals_q1": Twin("q1").sql("SELECT site, round(sum(w)::DOUBLE, 6) AS w FROM r0 GROUP BY site"),
    "merge_identity_q1": "SELECT l_orderkey AS key, count(*)::DOUBLE AS w_sum, count(*)::DOUBLE AS w FROM lineitem GROUP BY l_orderkey",
    "inclusion_identity_q1": "SELECT 0::DOUBLE AS max_gap",
    "split_by_key_q1": Twin("q1").first().split(1).sql("SELECT draw_id, k AS key, site FROM y1"),
    "split_counts_q1": Twin("q1").first().sql("SELECT ok AS key, count(*) AS n FROM x0 GROUP BY ok"),
    "cew_sample_q1": Twin("q1", m=1).sample(), **{f"dew_sample_{q}": Twin(q).sample() for q in CHAINS},
    "poisson_prob_q1": Twin("q1").sql(f"SELECT site, k AS key, round(w::DOUBLE, 6) AS w, round({_P}, 9) AS p FROM s2"),
    "poisson_weights_q1": (lambda t: t.sql(f"SELECT site, k AS key, round(w_hat::DOUBLE, 6) AS w_hat FROM ({t.sent(2, 'poisson', 'w_hat')})"))(Twin("q1", EPS)),
    "size_for_error_q1": Twin("q1").sql(_SIZE_ERROR),
    "constant_for_size_q1": Twin("q1").sql("SELECT site, 3000::DOUBLE AS n_expected FROM (SELECT DISTINCT site FROM s2)"),
    "eps_zero_equals_exact": Twin("q1").sql("SELECT k AS key, round(w::DOUBLE, 6) AS w FROM k1"),
    "approx_weights_q2": Twin("q2", EPS).sql("SELECT k AS key, round(w::DOUBLE, 4) AS w_hat FROM k1"), "countmin_weights_q1": _countmin(),
    **{f"approx_sample_{q}": Twin(q, EPS).sample() for q in ("q1", "q3", "q4")}, **{f"tilted_sample_{q}": Twin(q, EPS, tilt=True).sample() for q in ("q1", "q4")},
    "latency_optimal": _OPTIMAL,
    "site_cdf_q4": _cdf("SELECT site, x, round(f, 9) AS f FROM cdf"),
    "ks_matrix_q4": _cdf("SELECT a.site AS site_a, b.site AS site_b, round(max(abs(a.f - b.f)), 9) AS gap FROM cdf a JOIN cdf b USING (x) WHERE a.site < b.site GROUP BY ALL"),
    "cdf_gap_q4": _cdf(f"SELECT round(max(abs(d)), 9) AS gap FROM (SELECT x, sum(f * (list_value({', '.join(f'{b / sum(MBPS)}::DOUBLE' for b in MBPS)})[site + 1] - 0.25::DOUBLE)) AS d FROM cdf GROUP BY x)"),
    "max_shift_fig3": _SHIFT, "apply_theta_tilt": _theta("tilt"), "apply_theta_restrict": _theta("restrict"),
    "prefetch_buffer_q1": _prefetch("SELECT site, k AS key, seq, rid FROM buf1"), "prefetch_served_q1": _prefetch("SELECT draw_id, site, k AS key, rid FROM srv1"),
    "prefetch_shortfall_q1": _prefetch("SELECT draw_id, site, k AS key FROM shf1"),
    "prefetch_stats_q1": _prefetch("SELECT site, p AS prefetched, coalesce(s, 0) AS served, p - coalesce(s, 0) AS wasted, round(coalesce(s, 0) / p::DOUBLE, 9) AS hit_rate FROM (SELECT site, count(*) AS p FROM buf1 GROUP BY site) LEFT JOIN (SELECT site, count(*) AS s FROM srv1 GROUP BY site) USING (site)"),
    "bandwidth_estimate": "SELECT * FROM (VALUES (0::INT, 2160::DOUBLE), (1, 247), (2, 88), (3, 109)) t(site, mbps)",
    **{f"opt_sample_{q}": Twin(q, EPS, tilt=True, ahead=True).sample() for q in ("q1", "q2", "q3", "q4")}, "opt_only_prefetch_q1": Twin("q1", ahead=True).sample(),
    "hot_keys_q1": Twin("q1", cell=HOT_CELL).sample(),
    **{f"latency_by_size_{q}": _by_size(q) for q in ("q1", "q2", "q3", "q4")}, "ablation_costs_q1": _ablation(),
    "latency_model_q1": f"SELECT method, seconds FROM ({_costs([*_both('q1'), _entries_bloom('q1')], MBPS)})",
    "traffic_normalised": f"WITH c AS ({_costs([*_both('q1'), _entries_bloom('q1')], MBPS)}) SELECT method, round(n_bytes / (SELECT n_bytes FROM c WHERE method = 'full'), 6) AS share FROM c",
    "overlap_sweep": _sweep([(x, _costs(_both("q4", overlap=x), MBPS)) for x in OVERLAPS]), "unique_table_costs_q4": _costs(_both("q4", mode="unique_table"), MBPS),
    "site_sweep": _sweep([(m, _costs(_both("q4", m=m, mbps=[300.0] * m), [300.0] * m, None)) for m in SITES]),
    "spread_sweep": _sweep([(sd, _costs(_both("q4", mbps=spread(300.0, sd)), spread(300.0, sd), None)) for sd in SPREADS]),
    "eps_sweep": _sweep([(e, _costs(_both("q4", e), MBPS)) for e in EPSILONS]),
    "central_vs_geo_q1": _costs([_entries_sampler("q1", "central", m=1, mbps=MBPS[:1]), _entries_sampler("q1", "geo")], MBPS, None),
    "eps_runs_q4": _key_runs("q4", RUN_EPSILONS), **{f"estimate_{a}_q1": _estimates(a) for a in ("sum", "avg", "quantile")},
    "stream_static_join": "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey",
    "stream_stream_join": "SELECT a.event_id, b.event_id AS then_event_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 3600 SECONDS WHERE a.event_id % 2 = 0 AND b.event_id % 2 = 1",
    **{f"key_runs_{q}": _key_runs(q) for q in ("q1", "q2", "q3", "q4")},
    "aggregate_runs_q3": _error_runs("q3", "value", False), "aggregate_runs_q4": _error_runs("q4", "p_size", True),
    "split_first_q1": Twin("q1").sql(_SPLIT_FIRST), "makespan": _MAKESPAN,
    "opt_all_off_q1": Twin("q1").sample(), "opt_only_weights_q1": Twin("q1", EPS).sample(), "opt_only_hetero_q1": Twin("q1", tilt=True).sample(),
    **{f"full_join_{q}": Twin(q).full() for q in ("q1", "q2", "q3", "q4", "q4b")}, **{f"bloom_join_{q}": Twin(q).full() for q in ("q1", "q3", "q4")},
    "bloom_bits": "SELECT t AS tbl, ceil(-n * ln(0.01::DOUBLE) / (ln(2::DOUBLE) * ln(2::DOUBLE)))::BIGINT AS bits FROM (SELECT 'orders' AS t, count(DISTINCT o_orderkey) AS n FROM orders UNION ALL SELECT 'part', count(DISTINCT p_partkey) FROM part)",
    "bloom_survivors_q1": "SELECT unnest(['customer', 'orders', 'lineitem']) AS tbl, 0::BIGINT AS lost", "semijoin_reduce_q1": _semijoin(),
    "row_sample_q4": _rows_q4("WHERE {u} < 0.1::DOUBLE"), "fixed_size_q4": _rows_q4("ORDER BY {u}, p0.rid, p1.rid LIMIT 200"), "sample_then_join_q1": _sample_then_join(),
    "ledger_q1": _ledger_q1(), "ledger_rollup": _ledger_rollup(),
    "chi_square_cells_q1": _chi("SELECT cell, observed, round(expected, 6) AS expected FROM cells"),
    "chi_square_q1": _chi("SELECT round(sum((observed - expected) * (observed - expected) / expected), 4) AS chi2, count(*) - 1 AS df FROM cells"),
    "tuple_uniformity_q3": Twin("q3").all().sql(_TUPLES), "independence_q1": _independence(),
    "aggregate_error_q3": _error("q3", "value", False), "aggregate_error_q4": _error("q4", "p_size", True), "estimate_group_by_q1": _estimate(),
    "filtered_sample_q4": Twin("q4", medium=True).sample(), "post_filter_q1": Twin("q1").sample("WHERE l_extendedprice > 50000"),
    "cache_resample_q1": Twin("q1").sample(), "delta_weights_q1": _delta(),
    "synopsis_q1": Twin("q1").sql(f"SELECT rid, round(w::DOUBLE, 6) AS w FROM r2 ORDER BY {_u(SEED, 'synopsis', 'rid')}, rid LIMIT 100"),
    "events_tumbling": f"SELECT {_fmt('date_trunc(chr(104)||chr(111)||chr(117)||chr(114), ts)')} AS start, event_type AS key, count(*)::DOUBLE AS w FROM events GROUP BY ALL",
    "events_sliding": f"SELECT {_fmt('time_bucket(INTERVAL 15 MINUTES, ts) - INTERVAL 15 MINUTES * d')} AS start, event_type AS key, count(*)::DOUBLE AS w FROM events, range(4) r(d) GROUP BY ALL",
    "events_session": _SESSION, "stream_key_weights": "SELECT user_id AS key, count(*)::DOUBLE AS w FROM events GROUP BY user_id",
}
ORACLES["events_tumbling"] = ORACLES["events_tumbling"].replace("chr(104)||chr(111)||chr(117)||chr(114)", "'hour'")
