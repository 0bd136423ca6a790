"""DuckDB text for the registered queries: graphs, deterministic walk cascades and exact iterations.

Written independently of the Spark plans; only parameters are shared.
"""

from __future__ import annotations

from dataclasses import dataclass, field

EPS = 0.2
SEED = 42


def md5_int(text: str, digits: int) -> str:
    return f"CAST(('0x' || substr(md5({text}), 1, {digits})) AS BIGINT)"


def draw(*key: str) -> str:
    return md5_int("concat_ws(':', " + ", ".join(f"CAST({k} AS VARCHAR)" for k in key) + ")", 13)


def _tokens(text: str) -> str:
    return f"list_filter(string_split_regex(lower({text}), '[ \\t\\n\\r]+'), lambda t: t <> '')"


PAIRS = {
    "purchase": "SELECT 2 * o_custkey AS a, 2 * l_partkey + 1 AS b, sum(l_quantity) AS freq FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL",
    "supply": "SELECT 2 * l_partkey AS a, 2 * l_suppkey + 1 AS b, sum(l_quantity) AS freq FROM lineitem GROUP BY ALL",
    "clicks": "SELECT 2 * user_id AS a, 2 * CAST(json_extract_string(props, '$.k') AS BIGINT) + 1 AS b, count(*) AS freq FROM events WHERE event_type IN ('click', 'view') GROUP BY ALL HAVING b IS NOT NULL",
    "docword": f"SELECT a, 2 * {md5_int('token', 15)} + 1 AS b, count(*) AS freq FROM (SELECT 2 * doc_id AS a, unnest({_tokens('text')}) AS token FROM documents) GROUP BY ALL",
    "geo": "SELECT 4 * n_regionkey::BIGINT AS a, 4 * n_nationkey::BIGINT + 1 AS b, 1 AS freq FROM nation UNION ALL SELECT 4 * s_nationkey::BIGINT + 1, 4 * s_suppkey + 2, 1 FROM supplier UNION ALL SELECT 4 * c_nationkey::BIGINT + 1, 4 * c_custkey + 3, 1 FROM customer",
    "benchdoc": f"""WITH d AS (SELECT 2 * doc_id AS a, {_tokens('text')} AS t FROM documents), q AS (SELECT 2 * item_id + 1 AS b, {_tokens('text')} AS t FROM benchmark),
        ds AS (SELECT DISTINCT a, array_to_string(t[i:i + 7], ' ') AS s FROM (SELECT a, t, unnest(range(1, len(t) - 6)) AS i FROM d)),
        qs AS (SELECT DISTINCT b, array_to_string(t[i:i + 7], ' ') AS s FROM (SELECT b, t, unnest(range(1, len(t) - 6)) AS i FROM q))
        SELECT a, b, count(*) AS freq FROM ds JOIN qs USING (s) GROUP BY ALL""",
}
PAIRS["docword_all"] = PAIRS["docword"]
RULES = {"docword_all": (1, "log2(1 + freq)"), "purchase": (2, "log2(freq)"), "docword": (2, "log2(freq)"), "supply": (2, "log2(freq)"), "clicks": (1, "log2(1 + freq)"), "geo": (1, "1.0"), "benchdoc": (1, "log2(1 + freq)")}
LINKS = {
    "hyperlink": f"SELECT {md5_int('url', 15)} AS src, {md5_int('target', 15)} AS dst, count(*) AS freq, 1.0 AS weight FROM (SELECT url, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS target FROM pages) GROUP BY url, target",
    "thread": "SELECT (conv_id << 20) + turn AS src, (conv_id << 20) + coalesce(lead(turn) OVER (PARTITION BY conv_id ORDER BY turn), min(turn) OVER (PARTITION BY conv_id)) AS dst, 1.0 AS freq, 1.0 AS weight FROM (SELECT DISTINCT conv_id, turn FROM conversations)",
    "similarity": """SELECT src, dst, weight AS freq, weight FROM (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) AS weight,
        row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 6) DESC, b.vec_id) AS r
        FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10 AND weight > 0""",
}


def edges(graph: str, dangling: bool = True) -> str:
    """SELECT of (src, dst, freq, weight, w_int)."""
    if graph in PAIRS:
        least, weight = RULES[graph]
        return f"""SELECT src, dst, CAST(freq AS DOUBLE) AS freq, w AS weight, CAST(greatest(1, round(w * 1048576)) AS BIGINT) AS w_int FROM (
            SELECT CAST(a AS BIGINT) AS src, CAST(b AS BIGINT) AS dst, freq, CAST({weight} AS DOUBLE) AS w FROM ({PAIRS[graph]}) WHERE freq >= {least}
            UNION ALL SELECT CAST(b AS BIGINT), CAST(a AS BIGINT), freq, CAST({weight} AS DOUBLE) FROM ({PAIRS[graph]}) WHERE freq >= {least})"""
    base = f"SELECT src, dst, CAST(sum(freq) AS DOUBLE) AS freq, CAST(sum(weight) AS DOUBLE) AS weight, CAST(greatest(1, round(sum(weight) * 1048576)) AS BIGINT) AS w_int FROM ({LINKS[graph]}) GROUP BY src, dst"
    if not dangling:
        return base
    return f"WITH e AS ({base}) FROM e UNION ALL SELECT DISTINCT dst, dst, 1.0, 1.0, 1048576 FROM e WHERE dst NOT IN (SELECT src FROM e)"


@dataclass
class Sql:
    """A WITH clause under construction; iterations are materialised, one CTE each."""

    ctes: list[str] = field(default_factory=list)
    n: int = 0

    def add(self, body: str, name: str | None = None) -> str:
        self.n += 1
        name = name or f"t{self.n}"
        self.ctes.append(f"{name} AS MATERIALIZED ({body})")
        return name

    def done(self, final: str) -> str:
        return "WITH RECURSIVE " + ",\n".join(self.ctes) + "\n" + final

    def graph(self, graph: str) -> None:
        self.add(edges(graph), "edges")
        self.add("SELECT src AS s, dst AS d, w_int, sum(w_int) OVER (PARTITION BY src ORDER BY dst) AS hi, sum(w_int) OVER (PARTITION BY src) AS tot FROM edges", "adj")
        self.add("SELECT s, d, w_int / tot AS alpha FROM adj", "moves")
        self.add("SELECT src AS node, count(*) AS degree FROM edges GROUP BY src", "deg")

    def plan(self, runs: list[tuple[int, int, int]]) -> str:
        rows = ", ".join(f"({r}, {-(-lam // th)}, {th}, {lam - th * (-(-lam // th) - 1)})" for r, lam, th in runs)
        return self.add(f"SELECT * FROM (VALUES {rows}) v(run, eta, theta, tail)")

    def segments(self, runs: list[tuple[int, int, int]]) -> str:
        """Segments with columns run, src, seg, eta, goal, last, path."""
        return self.grown(self.plan(runs), max(th for _, _, th in runs))

    def grown(self, p: str, most: int) -> str:
        """Segments of a plan table whose thetas are at most ``most``."""
        key = draw(str(SEED), "run", "src", "seg", "1")
        t = self.add(
            f"""SELECT run, src, seg, eta, goal, d AS last, [src, d] AS path FROM (SELECT p.run, n.node AS src, p.eta, g.seg, CASE WHEN g.seg = p.eta THEN p.tail ELSE p.theta END AS goal
            FROM deg n, {p} p, LATERAL (SELECT unnest(range(1, p.eta + 1)) AS seg) g) JOIN adj ON s = src AND {key} % tot >= hi - w_int AND {key} % tot < hi"""
        )
        for j in range(2, most + 1):
            key = draw(str(SEED), "run", "src", "seg", str(j))
            t = self.add(
                f"""SELECT * FROM {t} WHERE goal < {j} UNION ALL SELECT run, src, seg, eta, goal, d, list_append(path, d)
                FROM {t} JOIN adj ON goal >= {j} AND s = last AND {key} % tot >= hi - w_int AND {key} % tot < hi"""
            )
        return t

    def doubled(self, runs: list[tuple[int, int, int]]) -> str:
        return self.merged(self.segments(runs), max(-(-lam // th) for _, lam, th in runs))

    def merged(self, t: str, top: int) -> str:
        """Walks from segments of which a run has at most ``top`` per node."""
        while top > 1:
            t = self.add(
                f"""SELECT * FROM {t} WHERE eta = 1
                UNION ALL SELECT run, src, seg, (eta + 1) // 2, goal, last, path FROM {t} WHERE eta > 1 AND 2 * seg = eta + 1
                UNION ALL SELECT a.run, a.src, a.seg, (a.eta + 1) // 2, a.goal, b.last, list_concat(a.path, b.path[2:]) FROM {t} a JOIN {t} b
                ON a.run = b.run AND a.last = b.src AND a.seg + b.seg = a.eta + 1 WHERE a.eta > 1 AND 2 * a.seg < a.eta + 1"""
            )
            top = (top + 1) // 2
        return t

    def thetas(self, lengths: list[int], model: str = "items") -> str:
        """(run, lam, theta) with the least cost of all runs together, by trying every cap on theta."""
        runs = self.add(f"SELECT * FROM (VALUES {', '.join(map(str, enumerate(lengths, 1)))}) v(run, lam)")
        cost = "ceil(lam / theta) * theta * theta - theta * theta + power(lam - theta * (ceil(lam / theta) - 1), 2) + 2 * lam * ceil(log2(ceil(lam / theta)))" if model == "items" else "lam * theta + lam * log2(lam / theta)"
        costs = self.add(f"SELECT lam, theta, CAST({cost} AS DOUBLE) AS cost FROM (SELECT DISTINCT lam FROM {runs}), (SELECT range AS theta FROM range(1, {max(lengths) + 1})) WHERE theta <= lam")
        caps = self.add(
            f"""SELECT cap, {3 if model == 'items' else 1} * (SELECT count(*) FROM edges) * cap + (SELECT count(*) FROM deg) * sum(best) AS total FROM (
            SELECT cap, run, min(cost) AS best FROM (SELECT range AS cap FROM range(1, {max(lengths) + 1})), {runs} r JOIN {costs} c ON c.lam = r.lam WHERE theta <= cap GROUP BY cap, run) GROUP BY cap"""
        )
        return self.add(
            f"""SELECT run, lam, theta FROM (SELECT run, r.lam, theta, row_number() OVER (PARTITION BY run ORDER BY cost, theta) AS n FROM {runs} r JOIN {costs} c ON c.lam = r.lam
            WHERE theta <= (SELECT cap FROM {caps} ORDER BY total, cap LIMIT 1)) WHERE n = 1"""
        )

    def adaptive(self, lengths: list[int]) -> str:
        """Doubling walks with the thetas of least cost."""
        p = self.add(f"SELECT run, CAST(ceil(lam / theta) AS BIGINT) AS eta, theta, CAST(lam - theta * (ceil(lam / theta) - 1) AS BIGINT) AS tail FROM {self.thetas(lengths)}")
        return self.merged(self.grown(p, max(lengths)), max(lengths))

    def own_lengths(self, count: int) -> str:
        """(src, run, node) for every position of walks that toss a coin at each node."""
        stop = int(EPS * (1 << 52))
        toss, key = draw(str(SEED), "run", "src", "1", "step", repr("t")), draw(str(SEED), "run", "src", "1", "step")
        self.ctes.append(
            f"""own(src, run, node, step) AS (SELECT node, range, node, 1::BIGINT FROM deg, range(1, {count + 1})
            UNION ALL SELECT src, run, d, step + 1 FROM own JOIN adj ON s = node AND {key} % tot >= hi - w_int AND {key} % tot < hi WHERE {toss} >= {stop})"""
        )
        return "own"

    def alias(self) -> str:
        """(s, slot, low, high, d): alias slots from running sums of gaps and surpluses."""
        e = self.add("SELECT s, d, CAST(tot AS BIGINT) AS tot, row_number() OVER (PARTITION BY s ORDER BY d) - 1 AS slot, count(*) OVER (PARTITION BY s) AS degree, CAST(w_int * count(*) OVER (PARTITION BY s) AS BIGINT) AS mass FROM adj")
        gap = self.add(f"SELECT *, CAST(sum(tot - mass) OVER (PARTITION BY s ORDER BY slot) AS BIGINT) AS g1, tot - mass AS g FROM {e} WHERE mass < tot")
        rich = self.add(f"SELECT *, CAST(sum(mass - tot) OVER (PARTITION BY s ORDER BY slot) AS BIGINT) AS s1, mass - tot AS r FROM {e} WHERE mass > tot")
        return self.add(
            f"""SELECT s, slot, degree, tot, 0::BIGINT AS low, least(mass, tot) AS high, d FROM {e} UNION ALL
            SELECT a.s, a.slot, a.degree, a.tot, a.mass + greatest(g1 - g, s1 - r) - (g1 - g), a.mass + least(g1, s1) - (g1 - g), b.d FROM {gap} a JOIN {rich} b ON a.s = b.s AND g1 - g < s1 AND s1 - r < g1"""
        )

    def sequential(self, lam: int, theta: int) -> str:
        s = self.segments([(1, lam, theta)])
        t = self.add(f"SELECT src, last, path FROM {s} WHERE seg = 1")
        for i in range(2, -(-lam // theta) + 1):
            t = self.add(f"SELECT a.src, b.last, list_concat(a.path, b.path[2:]) AS path FROM {t} a JOIN {s} b ON a.last = b.src AND b.seg = {i}")
        return t

    def scores(self, walks: str, divisor: str | None = None) -> str:
        v = self.add(f"SELECT src, node, count(*) AS visits FROM (SELECT src, unnest(path[:len(path) - 1]) AS node FROM {walks}) GROUP BY ALL")
        total = divisor or f"(SELECT sum(len(path) - 1) FROM {walks} WHERE src = (SELECT min(src) FROM {walks}))"
        return self.add(f"SELECT src, node, visits, visits / CAST({total} AS DOUBLE) AS score FROM {v}")

    def power(self, sources: str, iters: int) -> str:
        base = self.add(f"SELECT DISTINCT node AS src FROM {sources}")
        t = self.add(f"SELECT src, src AS node, 1.0::DOUBLE AS score FROM {base}")
        for _ in range(iters):
            t = self.add(
                f"SELECT src, node, sum(score) AS score FROM (SELECT src, d AS node, score * alpha * {1 - EPS} AS score FROM {t} JOIN moves ON s = node UNION ALL SELECT src, src, {EPS}::DOUBLE FROM {base}) GROUP BY ALL"
            )
        return t

    def dynamic(self, iters: int) -> str:
        t = self.add("SELECT node AS src, node, 1.0::DOUBLE AS score FROM deg")
        for _ in range(iters):
            t = self.add(f"SELECT src, node, sum(score) AS score FROM (SELECT s AS src, node, score * alpha * {1 - EPS} AS score FROM {t} JOIN moves ON d = src UNION ALL SELECT node, node, {EPS}::DOUBLE FROM deg) GROUP BY ALL")
        return t

    def rounded(self, iters: int, fixed: float | None = None) -> list[str]:
        t = self.add("SELECT node AS src, node, 0::BIGINT AS z FROM deg WHERE false")
        out = []
        for i in range(1, iters + 1):
            old, new = (fixed, fixed) if fixed else ((1 - EPS) ** ((i - 1) / 2), (1 - EPS) ** (i / 2))
            t = self.add(
                f"""SELECT src, node, CAST(floor(sum(x) / {new!r}::DOUBLE + 1e-9) AS BIGINT) AS z FROM (SELECT s AS src, node, alpha * z * {(1 - EPS) * old!r}::DOUBLE AS x FROM {t} JOIN moves ON d = src
                UNION ALL SELECT node, node, {EPS}::DOUBLE FROM deg) GROUP BY src, node HAVING floor(sum(x) / {new!r}::DOUBLE + 1e-9) > 0"""
            )
            out.append(t)
        return out

    def pagerank(self, iters: int) -> str:
        t = self.add("SELECT node, 1.0::DOUBLE / (SELECT count(*) FROM deg) AS score FROM deg")
        for _ in range(iters):
            t = self.add(f"SELECT node, sum(score) AS score FROM (SELECT d AS node, score * alpha * {1 - EPS} AS score FROM {t} JOIN moves ON s = node UNION ALL SELECT node, {EPS}::DOUBLE / (SELECT count(*) FROM deg) FROM deg) GROUP BY node")
        return t

    def sources(self, per_bucket: int) -> str:
        return self.add(
            f"SELECT node, degree, bucket FROM (SELECT *, row_number() OVER (PARTITION BY bucket ORDER BY {draw(str(SEED), repr('sample'), 'node')}, node) AS r FROM (SELECT node, degree, 1 + CAST(floor(log2(degree)) AS INTEGER) AS bucket FROM deg)) WHERE r <= {per_bucket} AND bucket <= 10"
        )

    def best(self, scores: str, k: int) -> str:
        return self.add(f"SELECT src, node, score, r AS rank FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY score DESC, node) AS r FROM {scores}) WHERE r <= {k}")

    def error(self, exact: str, approx: str, k: int) -> str:
        b = self.best(exact, k)
        return self.add(f"SELECT b.src, sum(abs(b.score - coalesce(a.score, 0))) / sum(b.score) AS err FROM {b} b LEFT JOIN {approx} a ON a.src = b.src AND a.node = b.node GROUP BY b.src")
