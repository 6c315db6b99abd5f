"""SQL for DuckDB: series sets and methods again, by joins, plain comparisons and recursion instead of bits and windows."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from catseries.functions.codec import FeatureCodec
from catseries.functions.predicates import Sketch
from catseries.sources import series as S


def _band(value: str, low, high) -> str:
    return f"CASE WHEN {value} < {low} THEN 0 WHEN {value} < {high} THEN 1 ELSE 2 END"


def _flag(condition: str) -> str:
    return f"CASE WHEN {condition} THEN 1 ELSE 0 END"


def _listed(made: Mapping[str, str], codec: FeatureCodec) -> str:
    return ", ".join(f"CAST({made[n]} AS BIGINT) AS f_{n}" for n in codec.names)


def usage() -> str:
    """CTE body: every grid hour joined with all events up to it."""
    types = S.EVENT_TYPES
    pairs = [(a, b) for i, a in enumerate(types) for b in types[i + 1 :]]
    in_last = lambda h: f"e.ts > g.at - INTERVAL {h} HOUR"
    parts = [f"count(e.event_id) FILTER (e.event_type = '{x}' AND {in_last(h)}) AS c_{x}_{h}" for x in types for h in (6, 24, 72)]
    parts += [f"max(e.ts) FILTER (e.event_type = '{x}') AS last_{x}" for x in types]
    parts += [f"count(e.event_id) FILTER ({in_last(h)}) AS c_{h}" for h in (6, 24, 48, 72)]
    parts += [f"coalesce(sum(e.cents) FILTER ({in_last(h)}), 0) AS s_{h}" for h in (24, 72)]
    parts += [f"coalesce(max(e.cents) FILTER ({in_last(72)}), 0) AS top", "arg_max(e.cents, e.n) AS now", "max(e.n) AS n"]
    made = {f"seen_{x}_{h}": _flag(f"c_{x}_{h} > 0") for x in types for h in (6, 24, 72)}
    made |= {f"after_{x}_{y}": _flag(f"last_{x} IS NOT NULL AND (last_{y} IS NULL OR last_{x} > last_{y})") for x, y in pairs}
    made |= {f"near_{x}_{y}": _flag(f"abs(epoch_us(last_{x}) - epoch_us(last_{y})) <= 43200000000") for x, y in pairs}
    made |= {
        "weekend": _flag("isodow(a.at) >= 6"), "count_6": _band("c_6", 1, 2), "count_24": _band("c_24", 2, 4), "count_72": _band("c_72", 6, 9),
        "sum_24": _band("s_24", 5000.5, 15000.5), "sum_72": _band("s_72", 20000.5, 40000.5), "max_72": _band("top", 8000.5, 15000.5),
        "latest": _band("coalesce(now, 0)", 2000.5, 6000.5), "hour": _band("hour(a.at)", 8, 16),
        "count_trend": "CASE WHEN c_24 < c_48 - c_24 THEN 0 WHEN c_24 = c_48 - c_24 THEN 1 ELSE 2 END",
        "value_trend": "CASE WHEN b.cents IS NULL OR now = b.cents THEN 1 WHEN now < b.cents THEN 0 ELSE 2 END",
    }
    return f"""
        SELECT a.user_id AS series_id, a.t, {_listed(made, S.USAGE_CODEC)} FROM (
            WITH e AS (SELECT *, CAST(round(value * 100) AS BIGINT) AS cents, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM events),
                 g AS (SELECT user_id, CAST(t AS BIGINT) AS t, TIMESTAMP '{S.GRID_START}' + to_hours(CAST(t - 1 AS BIGINT)) AS at FROM (SELECT DISTINCT user_id FROM events) u, range(1, {S.GRID_HOURS + 1}) r(t))
            SELECT g.user_id, g.t, g.at, {", ".join(parts)} FROM g LEFT JOIN e ON e.user_id = g.user_id AND e.ts <= g.at GROUP BY g.user_id, g.t, g.at) a
        LEFT JOIN (SELECT user_id, CAST(round(value * 100) AS BIGINT) AS cents, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM events) b
            ON b.user_id = a.user_id AND b.n = a.n - 1"""


def supply() -> str:
    total = lambda v, n: f"sum({v}) FILTER (b.t > a.t - {n})"
    made = {
        **{f"flag_{x}": _band(total(f"CASE WHEN b.l_returnflag = '{x.upper()}' THEN 1 ELSE 0 END", 15), 4, 6) for x in "arn"},
        "open": _band(total("CASE WHEN b.l_linestatus = 'O' THEN 1 ELSE 0 END", 15), 7, 9),
        "quantity": _band(total("b.q", 15), 357, 406), "discount": _band(total("b.d", 15), 70, 81), "tax": _band(total("b.x", 15), 56, 65), "price": _band(total("b.p", 15), 74000000, 85000000),
        "quantity_5": _band(total("b.q", 5), 113, 143), "price_5": _band(total("b.p", 5), 23400000, 29600000), "size": _band(total("b.p_size", 15), 359, 410),
        **{f"type_{x.lower()}": _flag(f"count(*) FILTER (b.p_type = '{x}') >= 3") for x in S.PART_TYPES},
        "quarter": "any_value(quarter(a.l_shipdate)) - 1",
        **{n: _flag(f"count(*) FILTER (b.l_returnflag = '{x}') > count(*) FILTER (b.l_returnflag = '{y}')") for n, x, y in (("a_over_r", "A", "R"), ("r_over_n", "R", "N"), ("a_over_n", "A", "N"))},
        "quantity_up": _flag(f"3 * {total('b.q', 5)} > {total('b.q', 15)}"), "price_up": _flag(f"3 * {total('b.p', 5)} > {total('b.p', 15)}"),
        "mostly_open": _flag("2 * count(*) FILTER (b.l_linestatus = 'O') > 15"),
    }
    rows = """SELECT l.*, p_type, p_size, CAST(round(l_quantity) AS BIGINT) AS q, CAST(round(l_discount * 100) AS BIGINT) AS d, CAST(round(l_tax * 100) AS BIGINT) AS x, CAST(round(l_extendedprice * 100) AS BIGINT) AS p,
            row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey) AS t FROM lineitem l JOIN part ON p_partkey = l_partkey"""
    return f"""
        SELECT a.l_suppkey AS series_id, a.t, {_listed(made, S.SUPPLY_CODEC)} FROM ({rows}) a JOIN ({rows}) b ON a.l_suppkey = b.l_suppkey AND b.t BETWEEN a.t - 14 AND a.t GROUP BY a.l_suppkey, a.t"""


def vector() -> str:
    made = {f"x{i}": _band(f"CAST(embedding[{i + 1}] AS DOUBLE)", *S.VECTOR_CUTS) for i in range(S.VECTOR_DIMS)}
    return f"""
        SELECT CAST(label * 1000 + r // 10 AS BIGINT) AS series_id, CAST(r % 10 + 1 AS BIGINT) AS t, {_listed(made, S.VECTOR_CODEC)}
        FROM (SELECT a.*, (SELECT count(*) FROM embeddings b WHERE b.label = a.label AND b.vec_id < a.vec_id) AS r FROM embeddings a)"""


def order() -> str:
    made = {
        "status": "CASE a.o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END", "priority": "CAST(a.o_orderpriority[1] AS INT) - 1", "price": _band("a.o_totalprice", 165000.005, 335000.005),
        "price_trend": "CASE WHEN b.o_totalprice IS NULL OR a.o_totalprice = b.o_totalprice THEN 1 WHEN a.o_totalprice < b.o_totalprice THEN 0 ELSE 2 END",
        "gap": _band("coalesce(date_diff('day', CAST(b.o_orderdate AS DATE), CAST(a.o_orderdate AS DATE)), 0)", 60, 240),
        "quarter": "quarter(a.o_orderdate) - 1", "weekend": _flag("isodow(a.o_orderdate) >= 6"), "urgent": _flag("a.o_orderpriority LIKE '1%'"),
    }
    rows = "SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS t FROM orders"
    return f"SELECT a.o_custkey AS series_id, a.t, {_listed(made, S.ORDER_CODEC)} FROM ({rows}) a LEFT JOIN ({rows}) b ON a.o_custkey = b.o_custkey AND b.t = a.t - 1"


def dialogue() -> str:
    made = {
        "role": "CASE a.role WHEN 'system' THEN 0 WHEN 'user' THEN 1 ELSE 2 END", "length": _band("length(coalesce(a.text, ''))", 100, 400),
        "newline": _flag("contains(a.text, chr(10))"), "digit": _flag("regexp_matches(a.text, '[0-9]')"), "question": _flag("contains(a.text, '?')"), "colon": _flag("contains(a.text, ':')"),
        "accent": _flag("strlen(a.text) > length(a.text)"), "longer": _flag("length(coalesce(a.text, '')) > length(coalesce(b.text, '')) AND b.conv_id IS NOT NULL"),
    }
    return f"SELECT a.conv_id AS series_id, a.turn + 1 AS t, {_listed(made, S.DIALOGUE_CODEC)} FROM conversations a LEFT JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn - 1"


def _group(c: str) -> str:
    return f"CASE WHEN {c} BETWEEN 'a' AND 'r' AND length({c}) = 1 THEN (ascii({c}) - 97) // 3 WHEN {c} BETWEEN 's' AND 'z' AND length({c}) = 1 THEN 6 ELSE 7 END"


def token(table: str = "documents", key: str = "doc_id") -> str:
    w = "k"
    made = {
        "length": _band(f"length({w})", 4, 8), "upper": _flag(f"regexp_matches({w}, '^[A-Z]')"), "caps": _flag(f"regexp_full_match({w}, '[A-Z]{{2,}}')"), "digit": _flag(f"regexp_matches({w}, '[0-9]')"),
        "punct": _flag(f"regexp_matches({w}, '[.,;:!?]')"), "ends": _flag(f"regexp_matches({w}, '[.!?]$')"), "accent": _flag(f"strlen({w}) > length({w})"), "vowel": _flag(f"regexp_matches({w}, '^[AEIOUaeiou]')"),
        "first": _group(f"lower({w})[1]"), "last": _group(f"lower({w})[-1]"), "vowels": _band(f"length(regexp_replace({w}, '[^AEIOUaeiou]', '', 'g'))", 2, 4),
        "at": _flag(f"contains({w}, '@')"), "slash": _flag(f"contains({w}, '/')"), "symbol": _flag(f"NOT regexp_matches({w}, '[A-Za-z]')"),
    }
    listed = f"SELECT {key} AS series_id, regexp_extract_all(coalesce(text, ''), '[^ \\t\\n\\r\\f\\x0B]+') AS ks FROM {table}"
    return f"SELECT series_id, CAST(t AS BIGINT) AS t, {_listed(made, S.TOKEN_CODEC)} FROM (SELECT series_id, unnest(ks) AS k, generate_subscripts(ks, 1) AS t FROM ({listed}))"


def markup() -> str:
    n = "lower(regexp_extract(g, '^</?([a-zA-Z0-9]+)', 1))"
    family = f"""CASE WHEN {n} IN ('p', 'b', 'i', 'em', 'span', 'br', 'strong') THEN 0 WHEN regexp_full_match({n}, 'h[1-6]') THEN 1 WHEN {n} = 'a' THEN 2 WHEN {n} IN ('ul', 'ol', 'li') THEN 3
        WHEN {n} IN ('table', 'tr', 'td', 'th') THEN 4 WHEN {n} IN ('div', 'article', 'nav', 'footer', 'header', 'main', 'section', 'aside') THEN 5 WHEN {n} IN ('script', 'style') THEN 6 ELSE 7 END"""
    made = {
        "closing": _flag("g LIKE '</%'"), "family": family, "attributes": _flag("contains(g, '=')"), "href": _flag("contains(g, 'href=')"),
        "script": _flag(f"{n} IN ('script', 'style')"), "list": _flag(f"{n} IN ('ul', 'ol', 'li')"), "heading": _flag(f"regexp_full_match({n}, 'h[1-6]')"),
    }
    listed = "SELECT page_id AS series_id, regexp_extract_all(coalesce(html, ''), '</?[a-zA-Z][^>]*>') AS gs FROM pages"
    return f"SELECT series_id, CAST(t AS BIGINT) AS t, {_listed(made, S.MARKUP_CODEC)} FROM (SELECT series_id, unnest(gs) AS g, generate_subscripts(gs, 1) AS t FROM ({listed}))"


#: The vectors of vector_tracks as they are.
TRACKS = "SELECT CAST(label * 1000 + (row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1) // 10 AS BIGINT) AS series_id, CAST((row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1) % 10 + 1 AS BIGINT) AS t, CAST(embedding AS DOUBLE[]) AS v FROM embeddings"

FEATURES = {"usage_grid": usage, "supply_line": supply, "vector_tracks": vector, "token_stream": token, "order_book": order, "dialogue": dialogue, "markup_stream": markup}


def words(codec: FeatureCodec, prefix: str = "f_") -> list[str]:
    """The words of a frame by arithmetic."""
    return ["CAST(" + " + ".join(f"{prefix}{n} * {1 << s.offset}" for n, s in codec.slots.items() if s.word == w) + f" AS BIGINT) AS w{w}" for w in range(codec.n_words)]


def pack(name: str) -> str:
    codec = S.SETS[name].codec
    return f"WITH f AS ({FEATURES[name]()}) SELECT series_id, t, {', '.join(words(codec))} FROM f"


def differs(codec: FeatureCodec, states: Mapping[str, int] | None, subspace=None, a: str = "f", b: str | None = None) -> str:
    """Number of features that differ, from an example (states) or between two rows."""
    names = [n for n in codec.names if subspace is None or n in subspace]
    right = (lambda n: str(states[n])) if states is not None else (lambda n: f"{b}.f_{n}")
    return "(" + " + ".join(f"CAST({a}.f_{n} <> {right(n)} AS BIGINT)" for n in names) + ")" if names else "0"


def clause(codec: FeatureCodec, wanted: Mapping[str, Sequence[int]] | None, a: str = "f") -> str:
    return " AND ".join(f"{a}.f_{n} IN ({', '.join(map(str, s))})" for n, s in (wanted or {}).items()) or "TRUE"


def example_states(codec: FeatureCodec, example: Sequence[int]) -> dict[str, int]:
    return {n: (example[s.word] >> s.offset) & ((1 << s.width) - 1) for n, s in codec.slots.items()}


def example_row(name: str, series_id: int, t: int) -> str:
    """CTE x with the one frame a sketch points at."""
    return f"x AS (SELECT * FROM f WHERE series_id = {series_id} AND t = {t})"


def sketch_value(codec: FeatureCodec, sketch: Sketch, x: str | None) -> tuple[str, str]:
    """(condition, distance) of a sketch whose example is row ``x``."""
    d = differs(codec, None, sketch.subspace, "f", x) if x else "0"
    parts = [clause(codec, sketch.clause)] if sketch.clause else []
    if x and sketch.tol is not None:
        parts.append(f"{d} <= {sketch.tol}")
    return " AND ".join(parts) or "TRUE", d


def fixed_hits(codec: FeatureCodec, mask: str, a: str, b: str, subspace=None) -> str:
    """Features of which some fixed bit differs, one feature at a time."""
    slots = [s for n, s in codec.slots.items() if subspace is None or n in subspace]
    return "(" + " + ".join(f"CAST(((xor({a}, {b}) & {mask}) >> {s.offset}) & {(1 << s.width) - 1} <> 0 AS BIGINT)" for s in slots) + ")"


def packed_words(name: str) -> str:
    """CTEs f and w: only the words of the frames are kept."""
    return f"f AS ({FEATURES[name]()}), w AS MATERIALIZED (SELECT series_id, t, {words(S.SETS[name].codec)[0]} FROM f)"


def words_search(name: str, at: tuple[int, int], sketch: Sketch) -> str:
    """Frames that match ``sketch`` with the frame ``at`` as example, on words taken apart by shifts."""
    codec = S.SETS[name].codec
    state = lambda n: f"((w.w0 >> {codec.slot(n).offset}) & {(1 << codec.slot(n).width) - 1})"
    where = " AND ".join([f"distance <= {sketch.tol}", *(f"{n} IN ({', '.join(map(str, s))})" for n, s in (sketch.clause or {}).items())])
    states = "".join(f", {state(n)} AS {n}" for n in sketch.clause or {})
    return f"""WITH {packed_words(name)}, x AS (SELECT w0 FROM w WHERE series_id = {at[0]} AND t = {at[1]}),
        d AS (SELECT w.series_id, w.t, {fixed_hits(codec, '-1', 'w.w0', 'x.w0', sketch.subspace)} AS distance{states} FROM w, x)
        SELECT series_id, t, distance FROM d WHERE {where}"""


def chain(name: str, series_id: int, places: Sequence[int], max_gap: int | None, tol: int, chosen: bool = False) -> str:
    """CTEs up to best: all chains by an m-way self join, the cheapest of each series."""
    codec = S.SETS[name].codec
    steps = [f"m{j} AS MATERIALIZED (SELECT series_id, t, d FROM (SELECT w.series_id, w.t, {fixed_hits(codec, '-1', 'w.w0', 'x.w0')} AS d FROM w, (SELECT w0 FROM w WHERE series_id = {series_id} AND t = {t}) x) WHERE d <= {tol})" for j, t in enumerate(places)]
    joins = "m0" + "".join(f" JOIN m{j} ON m{j}.series_id = m{j - 1}.series_id AND m{j}.t > m{j - 1}.t" + (f" AND m{j}.t <= m{j - 1}.t + {max_gap}" if max_gap else "") for j in range(1, len(places)))
    cum = " + ".join(f"m{j}.d" for j in range(len(places)))
    picks = "[" + ", ".join(f"m{j}.t" for j in range(len(places))) + "]"
    ends = f"ends AS (SELECT m0.series_id, {cum} AS cum, {picks} AS picks FROM {joins})"
    best = f"best AS (SELECT series_id, CAST(min(cum) AS BIGINT) AS distance{', arg_min(picks, (cum, picks)) AS picks' if chosen else ''} FROM ends GROUP BY series_id)"
    return f"WITH {packed_words(name)}, {', '.join(steps)}, {ends}, {best}"


def greedy(codec: FeatureCodec, max_flex: int) -> str:
    """CTEs s and runs over w (series_id, t, w0): greedy segmentation, a row of each series at a time by recursion."""
    (used,) = codec.used
    grown = f"(s.mask & ~xor(s.pattern, w.w0)) & {used}"
    fits = f"bit_count(xor({grown}, {used})) <= {max_flex}"
    return f"""s AS (SELECT series_id, t, CAST(1 AS BIGINT) AS seg_id, w0 AS pattern, CAST({used} AS BIGINT) AS mask FROM w WHERE t = 1
            UNION ALL SELECT w.series_id, w.t, CASE WHEN {fits} THEN s.seg_id ELSE s.seg_id + 1 END, CASE WHEN {fits} THEN s.pattern ELSE w.w0 END, CASE WHEN {fits} THEN {grown} ELSE {used} END
            FROM s JOIN w ON w.series_id = s.series_id AND w.t = s.t + 1),
        runs AS (SELECT series_id, seg_id, min(t) AS t_from, max(t) AS t_to, count(*) AS n, any_value(pattern) AS p0, arg_max(mask, t) AS m0 FROM s GROUP BY series_id, seg_id)"""


def runs(name: str, max_flex: int) -> str:
    """CTEs f, w, s and runs of a series set."""
    return f"{packed_words(name)}, {greedy(S.SETS[name].codec, max_flex)}"


def passage_places(tail: str) -> str:
    """CTE hits (item_id, doc_id, place): places of an item in a document once repeats of a word in a row are one, by comparing joined text."""
    coded = lambda table, key: f"SELECT series_id, t, {words(S.TOKEN_CODEC)[0]} FROM ({token(table, key)})"
    once = lambda name: f"(SELECT series_id, t, w0 FROM (SELECT *, lag(w0) OVER (PARTITION BY series_id ORDER BY t) AS b FROM {name}) WHERE b IS DISTINCT FROM w0)"
    return f"""WITH d AS MATERIALIZED ({coded('documents', 'doc_id')}), i AS MATERIALIZED ({coded('benchmark', 'item_id')}),
        dl AS MATERIALIZED (SELECT series_id AS doc_id, list(w0 ORDER BY t) AS ws FROM {once('d')} GROUP BY series_id),
        il AS MATERIALIZED (SELECT series_id AS item_id, list(w0 ORDER BY t) AS ws FROM {once('i')} GROUP BY series_id),
        p AS (SELECT doc_id, ws, unnest(ws) AS w0, generate_subscripts(ws, 1) AS place FROM dl),
        hits AS (SELECT item_id, doc_id, place FROM p JOIN il ON il.ws[1] = p.w0 WHERE p.ws[place:place + len(il.ws) - 1] = il.ws) {tail}"""


def warp_columns(pairs: str, m: str) -> str:
    """CTE col: columns of the alignment matrix, one step of every (query, series) at a time, from ``pairs`` (key, t, c: list of costs; t from 1)."""
    ways = "[CASE WHEN k = 1 THEN 0 ELSE least({p}[k], {p}[k - 1]) - list_sum(c[1:k - 1]) END FOR k IN range(1, j + 1)]"
    step = lambda p: f"[list_sum(c[1:j]) + list_min({ways.format(p=p)}) FOR j IN range(1, {m} + 1)]"
    far = f"list_transform(range(1, {m} + 1), lambda q: 1e9)"
    return f"""col AS (SELECT key, t, {step(f'({far})')} AS v FROM {pairs} AS a WHERE t = 1
            UNION ALL SELECT a.key, a.t, {step('col.v')} FROM col JOIN {pairs} AS a ON a.key = col.key AND a.t = col.t + 1)"""
