"""DuckDB SQL that answers the queries on its own: pair tables, two ways of mining, and their parts.

Two recipes mine independently of the engine: `enumerate_sql` lists all subsequences of short sides by bit masks, and
`grow_sql` walks canonical patterns in a recursive query over fixed-width cells and tests containment by LIKE.
"""

from __future__ import annotations

GAIN = """(
  (CASE WHEN pos > 0 THEN -pos / (pos + neg) * log2(pos / (pos + neg)) ELSE 0 END + CASE WHEN neg > 0 THEN -neg / (pos + neg) * log2(neg / (pos + neg)) ELSE 0 END)
  - (p + q) / (pos + neg) * (CASE WHEN p > 0 THEN -p / (p + q) * log2(p / (p + q)) ELSE 0 END + CASE WHEN q > 0 THEN -q / (p + q) * log2(q / (p + q)) ELSE 0 END)
  - (pos + neg - p - q) / (pos + neg) * (CASE WHEN pos > p THEN -(pos - p) / (pos + neg - p - q) * log2((pos - p) / (pos + neg - p - q)) ELSE 0 END
    + CASE WHEN neg > q THEN -(neg - q) / (pos + neg - p - q) * log2((neg - q) / (pos + neg - p - q)) ELSE 0 END)
)"""


def number(key: str, seed: object) -> str:
    return f"('0x' || substr(md5(({key})::VARCHAR || ':{seed}'), 1, 8))::BIGINT"


def halves(seqs: str) -> str:
    """(pair_id, l, r, label) of rows (pair_id, seq, label)."""
    return f"SELECT pair_id, seq[1:ceil(len(seq) / 2)::INT] AS l, seq[ceil(len(seq) / 2)::INT + 1:] AS r, label FROM ({seqs}) WHERE len(seq) >= 2"


EXAMPLE = """SELECT * FROM (VALUES
  (1, [1,2,4,4], [5,3,4,4,5], 1), (2, [1,2,4,4], [5,3,4,4,5], 1), (3, [1,2,4,4], [5,3,4,4,5], 1), (4, [1,1,2,4,4], [5,3,4,4,5], 1), (5, [2,3,4,4], [5,6,7], 1),
  (6, [1,2,4,4], [5,3,4,4,5], 0), (7, [1,2,4,4], [5,4,3,4,5], 0), (8, [1,2,4,4], [3,4,4], 0), (9, [1,4,4], [5,3,4,5,4], 0)) t(pair_id, l, r, label)"""

ORDERS = halves("""SELECT o_custkey AS pair_id, seq, (c_mktsegment = 'BUILDING')::INT AS label FROM (
  SELECT o_custkey, list(substr(o_orderpriority, 1, 1)::INT ORDER BY o_orderdate, o_orderkey) AS seq FROM orders GROUP BY 1) JOIN customer ON o_custkey = c_custkey""")

ORDERS_DIRECT = """SELECT o_custkey AS pair_id, l, r, (c_mktsegment = 'BUILDING')::INT AS label FROM (
  SELECT o_custkey, list(substr(o_orderpriority, 1, 1)::INT ORDER BY o_orderdate, o_orderkey) AS l,
    list(CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 WHEN 'P' THEN 3 ELSE 0 END ORDER BY o_orderdate, o_orderkey, CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 WHEN 'P' THEN 3 ELSE 0 END) AS r
  FROM orders GROUP BY 1) JOIN customer ON o_custkey = c_custkey"""


def order_sequences(column: str) -> str:
    return f"""SELECT l_orderkey AS key, list(code ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice, code) AS seq
  FROM lineitem JOIN (SELECT p_partkey, dense_rank() OVER (ORDER BY {column})::INT AS code FROM part) ON l_partkey = p_partkey GROUP BY 1"""


LINEITEM = halves(f"SELECT key AS pair_id, seq, (o_orderstatus = 'F')::INT AS label FROM ({order_sequences('p_type')}) JOIN orders ON key = o_orderkey")

USERDAY = halves("""SELECT user_id * 100000 + date_diff('day', DATE '1970-01-01', day) AS pair_id, seq, (total::DOUBLE > mid)::INT AS label FROM (
  SELECT user_id, ts::DATE AS day, list(code ORDER BY ts, event_id) AS seq, sum(value::DECIMAL(18,6)) AS total,
    quantile_cont(sum(value::DECIMAL(18,6))::DOUBLE, 0.5) OVER () AS mid
  FROM (SELECT *, CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 WHEN 'view' THEN 5 ELSE 6 END AS code FROM events) GROUP BY 1, 2)""")

DAYS = """SELECT date_diff('day', DATE '1970-01-01', day) AS pair_id, list(often ORDER BY part) AS l, list(dear ORDER BY part) AS r, (sum(bought) > sum(joined))::INT AS label FROM (
  SELECT day, part, min_by(code, (-n, code)) AS often, min_by(code, (-total, code)) AS dear, coalesce(sum(n) FILTER (code = 3), 0) AS bought, coalesce(sum(n) FILTER (code = 4), 0) AS joined FROM (
    SELECT ts::DATE AS day, hour(ts) // 4 AS part, CASE event_type WHEN 'click' THEN 1 WHEN 'error' THEN 2 WHEN 'purchase' THEN 3 WHEN 'signup' THEN 4 WHEN 'view' THEN 5 ELSE 6 END AS code,
      count(*) AS n, coalesce(sum(value::DECIMAL(18,6)), 0) AS total FROM events GROUP BY 1, 2, 3) GROUP BY 1, 2) GROUP BY 1"""


def synth_base(first: int, seed: int = 1) -> str:
    return halves(f"""SELECT key AS pair_id, seq, ({number('key', f'{seed}y')} % 2)::INT AS label FROM (
  SELECT * FROM ({order_sequences('p_brand')}) ORDER BY {number('key', f'{seed}d')}, key LIMIT {first})""")


def synth_patterns(pnum: int, psize: int, n_events: int, seed: int = 1) -> str:
    return f"""SELECT j, cls, seq[1:ceil(len(seq) / 2)::INT] AS pl, seq[ceil(len(seq) / 2)::INT + 1:] AS pr FROM (
  SELECT j::INT AS j, (1 - j % 2)::INT AS cls, list_transform(range(1, 3 + {number('j', f'{seed}s')} % {psize - 1}), lambda i: ({number("j || ':' || i", f'{seed}e')} % {n_events} + 1)::INT) AS seq
  FROM range({pnum}) t(j))"""


def synth(first: int, pnum: int, psize: int, pinst: int, n_events: int = 25, seed: int = 1) -> str:
    def put(side: str, pat: str, n: str) -> str:
        key = f"pair_id || ':' || j || ':{side}:' || i"
        places = f"list_sort(list_transform(range(1, len({pat}) + 1), lambda i: {number(key, f'{seed}p')} % ({n} + 1)))"
        return f"list_transform(list_zip({places}, {pat}, range(1, len({pat}) + 1)), lambda x: {{'at': 2 * x[1], 'j': j, 'i': x[3], 'e': x[2]}})"

    def merged(seq: str, more: str) -> str:
        own = f"list_transform({seq}, lambda e, i: {{'at': 2 * (i - 1) + 1, 'j': 0, 'i': 0::BIGINT, 'e': e}})"
        return f"list_transform(list_sort(list_concat({own}, coalesce({more}, []))), lambda x: x.e)"

    return f"""SELECT b.pair_id, {merged('b.l', 'h.l')} AS l, {merged('b.r', 'h.r')} AS r, label FROM ({synth_base(first, seed)}) b LEFT JOIN (
  SELECT pair_id, flatten(list({put('L', 'pl', 'nl')})) AS l, flatten(list({put('R', 'pr', 'nr')})) AS r FROM (
    SELECT pair_id, j, pl, pr, len(b.l) AS nl, len(b.r) AS nr FROM ({synth_base(first, seed)}) b JOIN ({synth_patterns(pnum, psize, n_events, seed)}) ON label = cls
    QUALIFY row_number() OVER (PARTITION BY j ORDER BY {number("pair_id || ':' || j", f'{seed}h')}, pair_id) <= {pinst}) GROUP BY 1) h ON b.pair_id = h.pair_id"""


def flat_pairs(pairs: str) -> str:
    return f"SELECT pair_id, array_to_string(l, ',') AS lseq, array_to_string(r, ',') AS rseq, label::INT AS label FROM ({pairs})"


def _tail(freq: str, total: str, min_disc: float, closed: bool, direct: bool = False) -> str:
    """Gain, thresholds, closure and flat output over rows (sl, sr: cells, p, q)."""
    pat = lambda c: f"('%' || replace({c}, '||', '|%|') || '%')"
    covers = f"(b.sl LIKE {pat('a.sl')} AND b.sr LIKE {pat('a.sr')})"
    if not direct:
        covers = f"({covers} OR (b.sr LIKE {pat('a.sl')} AND b.sl LIKE {pat('a.sr')}))"
    not_covered = f"AND NOT EXISTS (SELECT 1 FROM freq b WHERE b.p = a.p AND b.q = a.q AND length(b.sl) + length(b.sr) > length(a.sl) + length(a.sr) AND {covers})" if closed else ""
    plain = lambda c: f"regexp_replace(trim(replace({c}, '||', ','), '|'), '(^|,)0+', '\\1', 'g')"
    keep = f"AND gain >= {min_disc} - 1e-12" if min_disc > 0 else ""
    return f"""freq AS ({freq}),
scored AS (SELECT a.*, {GAIN} AS gain FROM (SELECT sl, sr, p::DOUBLE AS p, q::DOUBLE AS q FROM freq) a, (SELECT sum(label)::DOUBLE AS pos, count(*) - sum(label)::DOUBLE AS neg FROM ({total})))
SELECT {plain('a.sl')} AS pl, {plain('a.sr')} AS pr, p::BIGINT AS p, q::BIGINT AS q, (p + q)::BIGINT AS sup, round(gain, 6) AS gain FROM scored a WHERE true {keep} {not_covered}"""


def _cells(seq: str) -> str:
    return f"list_aggregate(list_transform({seq}, lambda x: '|' || lpad(x::VARCHAR, 5, '0') || '|'), 'string_agg', '')"


def enumerate_sql(pairs: str, min_sup: int | str, min_disc: float = 0, *, closed: bool = False, max_len: int | None = None) -> str:
    """All subsequences of both sides by bit masks, joined on the pair."""
    sub = lambda s: f"SELECT DISTINCT pair_id, label, {_cells(f'list_filter({s}, lambda x, i: (m >> (i - 1)::INT) & 1 = 1)')} AS s FROM (SELECT pair_id, label, {s}, unnest(range(1, 1 << len({s}))) AS m FROM pairs WHERE len({s}) > 0)"
    limit = f"WHERE length(a.s) + length(b.s) <= {7 * max_len}" if max_len else ""
    return f"""WITH pairs AS ({pairs}), subl AS ({sub('l')}), subr AS ({sub('r')}),
met AS (SELECT DISTINCT pair_id, a.label, least(a.s, b.s) AS sl, greatest(a.s, b.s) AS sr FROM subl a JOIN subr b USING (pair_id) {limit}),
{_tail(f'SELECT sl, sr, sum(label) AS p, count(*) - sum(label) AS q FROM met GROUP BY sl, sr HAVING count(*) >= {min_sup}', 'SELECT label FROM pairs', min_disc, closed)}"""


def grow_sql(pairs: str, min_sup: int | str, min_disc: float = 0, *, closed: bool = False, direct: bool = False) -> str:
    """Canonical growth as a recursive query: from pairs of frequent cells, an append at a time."""
    pat = lambda c: f"('%' || replace({c}, '||', '|%|') || '%')"
    occurs = lambda a, b: f"(l LIKE {pat(a)} AND r LIKE {pat(b)})" if direct else f"((l LIKE {pat(a)} AND r LIKE {pat(b)}) OR (l LIKE {pat(b)} AND r LIKE {pat(a)}))"
    order = (lambda a, b: "true") if direct else (lambda a, b: f"{a} <= {b}")
    return f"""WITH RECURSIVE raw AS ({pairs}), pairs AS MATERIALIZED (SELECT label, coalesce({_cells('l')}, '') AS l, coalesce({_cells('r')}, '') AS r FROM raw),
ev AS MATERIALIZED (SELECT cell FROM (SELECT DISTINCT pair_id, '|' || lpad(unnest(list_concat(l, r))::VARCHAR, 5, '0') || '|' AS cell FROM raw) GROUP BY cell HAVING count(*) >= {min_sup}),
grow AS (
  SELECT a.cell AS sl, b.cell AS sr, 'R' AS phase, sum(label) AS p, count(*) AS n FROM ev a, ev b, pairs WHERE {order('a.cell', 'b.cell')} AND {occurs('a.cell', 'b.cell')} GROUP BY a.cell, b.cell HAVING count(*) >= {min_sup}
  UNION ALL
  SELECT c.sl, c.sr, c.phase, sum(label), count(*) FROM (
    SELECT CASE WHEN side = 'L' THEN g.sl || e.cell ELSE g.sl END AS sl, CASE WHEN side = 'R' THEN g.sr || e.cell ELSE g.sr END AS sr, side AS phase
    FROM grow g, ev e, (VALUES ('L'), ('R')) s(side) WHERE side = 'L' OR g.phase = 'R') c, pairs
  WHERE {order('c.sl', 'c.sr')} AND {occurs('c.sl', 'c.sr')} GROUP BY c.sl, c.sr, c.phase HAVING count(*) >= {min_sup}),
{_tail('SELECT sl, sr, p, n - p AS q FROM grow', 'SELECT label FROM pairs', min_disc, closed, direct)}"""


def _literal(codes: list[int]) -> str:
    return "'" + "".join(f"|{c:05d}|" for c in codes) + "'"


def matches_sql(pairs: str, patterns: list[tuple[list[int], list[int]]]) -> str:
    """(pl, pr, pair_id, label) of the given patterns' occurrences; CTEs g (sl, sr, pl, pr) and hit."""
    pat = lambda c: f"('%' || replace({c}, '||', '|%|') || '%')"
    rows = ", ".join(f"({_literal(a)}, {_literal(b)}, '{','.join(map(str, a))}', '{','.join(map(str, b))}')" for a, b in patterns)
    return f"""WITH x AS (SELECT pair_id, label, coalesce({_cells('l')}, '') AS l, coalesce({_cells('r')}, '') AS r FROM ({pairs})), g(sl, sr, pl, pr) AS (VALUES {rows}),
hit AS (SELECT g.pl, g.pr, pair_id, label FROM x, g WHERE (l LIKE {pat('sl')} AND r LIKE {pat('sr')}) OR (l LIKE {pat('sr')} AND r LIKE {pat('sl')}))"""


def embedding(pat: list[int], seq: str) -> list[str]:
    """Ends of the leftmost embedding's prefixes, from 0; NULL from where the pattern doesn't go on."""
    out = ["0"]
    for e in pat:
        out.append(f"({out[-1]} + nullif(list_position({seq}[{out[-1]} + 1:], {e}), 0))")
    return out


def gap_lists(pat: list[int], seq: str, tight: bool) -> list[str]:
    """The events of each gap of pat in seq, as list expressions; NULL where it doesn't occur."""
    ends = embedding(pat, seq)
    at, out = f"({ends[-1]} + 1)" if tight else f"(len({seq}) + 1 + 0 * {ends[-1]})", []
    for e, before in zip(reversed(pat), reversed(ends[:-1])):
        at = f"({at} - list_position(list_reverse({seq}[1:{at} - 1]), {e}))"
        out.append(f"list_distinct({seq}[{before} + 1:{at} - 1])")
    return out[::-1]


def shared_gaps(pairs: str, pl: list[int], pr: list[int], tight: bool) -> str:
    """(side, slot, ev) of the events that every supporting pair lets into a gap: loose gaps unite the orientations, tight ones intersect them."""
    slots = [("L", i + 1, x, y) for i, (x, y) in enumerate(zip(gap_lists(pl, "l", tight), gap_lists(pl, "r", tight)))]
    slots += [("R", i + 1, x, y) for i, (x, y) in enumerate(zip(gap_lists(pr, "r", tight), gap_lists(pr, "l", tight)))]
    first = f"({embedding(pl, 'l')[-1]} + {embedding(pr, 'r')[-1]}) IS NOT NULL"
    second = f"({embedding(pl, 'r')[-1]} + {embedding(pr, 'l')[-1]}) IS NOT NULL"
    both = "list_intersect" if tight else "list_concat"
    rows = " UNION ALL ".join(
        f"SELECT pair_id, '{side}' AS side, {slot} AS slot, unnest(list_distinct(CASE WHEN one AND two THEN {both}({x}, {y}) WHEN one THEN {x} ELSE {y} END)) AS ev FROM sup" for side, slot, x, y in slots
    )
    return f"""WITH sup AS (SELECT * FROM (SELECT *, {first} AS one, {second} AS two FROM ({pairs})) WHERE one OR two), e AS ({rows})
SELECT side, slot, ev FROM e GROUP BY ALL HAVING count(*) = (SELECT count(*) FROM sup)"""


def forward(pairs: str, pl: list[int], pr: list[int]) -> str:
    """(side, ev) of the events that can be appended to a side in every supporting pair."""
    first = f"({embedding(pl, 'l')[-1]} + {embedding(pr, 'r')[-1]}) IS NOT NULL"
    second = f"({embedding(pl, 'r')[-1]} + {embedding(pr, 'l')[-1]}) IS NOT NULL"
    rows = " UNION ALL ".join(
        f"SELECT pair_id, '{side}' AS side, unnest({seq}[{embedding(pat, seq)[-1]} + 1:]) AS ev FROM sup WHERE {live}"
        for side, pat, seq, live in (("L", pl, "l", "one"), ("L", pl, "r", "two"), ("R", pr, "r", "one"), ("R", pr, "l", "two"))
    )
    return f"""WITH sup AS (SELECT * FROM (SELECT *, {first} AS one, {second} AS two FROM ({pairs})) WHERE one OR two), e AS (SELECT DISTINCT * FROM ({rows}))
SELECT side, ev FROM e GROUP BY ALL HAVING count(*) = (SELECT count(*) FROM sup)"""
