"""DuckDB twins of the workloads, composed from named common table expressions."""

from __future__ import annotations

import re

from placegraph.functions.dialect import DuckSql
from placegraph.functions.geo import GEOHASH_ALPHABET
from placegraph.models import fixed
from placegraph.models.nets import RELATIONS
from placegraph.sources.placelayer import EAST, KINDS, NORTH, RADII, SHOPS
from placegraph.workloads import CITIES, RUNS, STORED


def case(values, index: str) -> str:
    arms = " ".join(f"WHEN {i} THEN {v!r}" if isinstance(v, str) else f"WHEN {i} THEN CAST({v} AS DOUBLE)" for i, v in enumerate(values))
    return f"CASE {index} {arms} END"


def hav(a: str, b: str, c: str, d: str) -> str:
    return f"(2 * 6371000.0 * asin(sqrt(least(1.0::DOUBLE, pow(sin((radians({c}) - radians({a})) / 2), 2) + cos(radians({a})) * cos(radians({c})) * pow(sin((radians({d}) - radians({b})) / 2), 2)))))"


def plane(a: str, b: str, c: str, d: str) -> str:
    return f"(111195.0::DOUBLE * sqrt(pow({c} - {a}, 2) + pow(({d} - {b}) * cos(radians(({a} + {c}) / 2)), 2)))"


def bucket(text: str, n: str = "1000") -> str:
    return f"(CAST('0x' || substr(md5({text}), 1, 7) AS BIGINT) % {n})"


def words(text: str) -> str:
    clean = f"trim(regexp_replace(regexp_replace(lower(coalesce({text}, '')), '[^a-z0-9 ]', ' ', 'g'), ' +', ' ', 'g'))"
    return f"list_filter(string_split({clean}, ' '), lambda w: w <> '')"


def similar(a: str, b: str, percent: int) -> str:
    return f"(100 * (greatest(length({a}), length({b})) - levenshtein({a}, {b})) >= {percent} * greatest(length({a}), length({b})))"


def prf(tp: str, pred: str, true: str) -> str:
    return f"round(CASE WHEN {pred} > 0 THEN {tp} / {pred}::DOUBLE ELSE 0.0 END, 6) AS precision, round(CASE WHEN {true} > 0 THEN {tp} / {true}::DOUBLE ELSE 0.0 END, 6) AS recall, round(CASE WHEN {tp} > 0 THEN 2.0 * {tp} / ({pred} + {true})::DOUBLE ELSE 0.0 END, 6) AS f1"


_OWN = "concat_ws(' ', p_name, lower(p_type), replace(p_brand, 'Brand#', ''))"
_BRUTE = "member m JOIN anchor a ON abs(m.lat - a.lat) < 0.05 AND abs(m.lon - a.lon) < 0.2"
_STREET = "'street ' || (home % 17) || ' no ' || (p % 83)"

CTE: dict[str, str] = {
    "anchor": f"""SELECT 1000000000 + s_suppkey AS place_id, s_suppkey AS sk, n_regionkey AS region, n_nationkey AS city,
        CASE WHEN s_suppkey % 10 = 9 THEN concat_ws(' ', n_name, s_suppkey) ELSE concat_ws(' ', n_name, {case(KINDS, "s_suppkey % 5")}, s_suppkey) END AS name,
        {case(KINDS, "s_suppkey % 5")} AS category,
        12.0::DOUBLE * n_regionkey - 24.0 + ((7919 * s_suppkey) % 601 - 300) * 0.0001::DOUBLE AS lat,
        7.0::DOUBLE * n_nationkey - 84.0 + ((104729 * s_suppkey) % 601 - 300) * 0.0001::DOUBLE AS lon,
        {case(RADII, "s_suppkey % 5")} AS radius FROM supplier JOIN nation ON s_nationkey = n_nationkey""",
    "part1": "SELECT p_partkey AS p, p_name, p_type, p_brand, p_partkey % n AS home, p_partkey // n AS q, n FROM part, (SELECT count(*) AS n FROM supplier)",
    "part2": "SELECT *, q % 10 AS role, CASE WHEN q % 10 = 7 THEN q - 7 ELSE q END AS hq FROM part1",
    "part3": "SELECT *, (31 * home + 17 * hq) % 97 AS u, (13 * home + 29 * hq) % 8 AS turn, CASE WHEN role = 7 THEN p - 7 * n END AS twin_of FROM part2",
    "part4": f"""SELECT x.*, a.region, a.city, a.name AS home_name, a.lat AS hlat, a.lon AS hlon, a.radius, {_OWN.replace("p_", "x.p_")} AS own, {_OWN.replace("p_", "t.p_")} AS twin_name,
        CASE WHEN role IN (5, 6) THEN radius * (100 + u % 60) / 100 WHEN role IN (8, 9) THEN least(1400.0::DOUBLE, radius * (70 + 3 * u) / 100 + 40) ELSE radius * (10 + u % 85) / 100 END AS dist
        FROM part3 x JOIN anchor a ON a.sk = x.home LEFT JOIN part t ON t.p_partkey = x.twin_of""",
    "planted": f"""SELECT p AS place_id, region, city, home, role, twin_of, dist,
        CASE WHEN role = 7 THEN replace(replace(twin_name, 'r', ''), ' ', '  ') WHEN role IN (5, 6) AND p % 2 = 0 THEN own || ' ' || home_name ELSE own END AS name,
        CASE WHEN p % 3 = 0 THEN NULL WHEN role = 7 OR (role < 5 AND u % 2 = 0) THEN {_STREET} || ' ' || home_name ELSE {_STREET} END AS address,
        CASE WHEN p % 500 = 7 THEN NULL WHEN role IN (5, 6) THEN CASE WHEN p % 11 = 0 THEN 'kiosk' WHEN p % 2 = 0 THEN 'parking' ELSE 'taxi stand' END WHEN role IN (8, 9) AND p % 4 = 0 THEN 'parking' ELSE CASE p_type {" ".join(f"WHEN '{k}' THEN '{v}'" for k, v in SHOPS.items())} END END AS category,
        hlat + dist * {case(NORTH, "turn")} / 111195.0::DOUBLE + CASE WHEN role = 7 THEN 0.00003::DOUBLE ELSE 0.0::DOUBLE END AS lat,
        hlon + dist * {case(EAST, "turn")} / 111195.0::DOUBLE / cos(radians(hlat)) AS lon FROM part4""",
    "member": "SELECT place_id, region, city, name, address, category, lat, lon FROM planted",
    "place": "SELECT place_id, region, city, name, NULL::VARCHAR AS address, category, lat, lon, 1 AS is_anchor FROM anchor UNION ALL SELECT *, 0 FROM member",
    "truth": "SELECT place_id AS head, 'part_of' AS relation, 1000000000 + home AS tail FROM planted WHERE role IN (0,1,2,3,4,7) UNION ALL SELECT place_id, 'serves', 1000000000 + home FROM planted WHERE role IN (5,6) UNION ALL SELECT place_id, 'same_as', twin_of FROM planted WHERE role = 7",
    "allnear": f"SELECT * FROM (SELECT m.place_id AS head, a.place_id AS tail, {hav('m.lat', 'm.lon', 'a.lat', 'a.lon')} AS dist_m, {plane('m.lat', 'm.lon', 'a.lat', 'a.lon')} AS plane_m, sqrt(pow(m.lat - a.lat, 2) + pow(m.lon - a.lon, 2)) AS deg FROM {_BRUTE}) WHERE least(dist_m, plane_m, deg * 111195.0) <= 2000",
    "near": "SELECT head, tail, dist_m FROM allnear WHERE dist_m <= 1500",
    "pair0": "SELECT x.head AS head, y.head AS tail, min(x.tail) AS anchor FROM near x JOIN near y ON x.tail = y.tail AND x.head > y.head GROUP BY 1, 2",
    "pairn": f"SELECT r.head, r.tail, r.anchor, h.name AS hn, t.name AS tn, {hav('h.lat', 'h.lon', 't.lat', 't.lon')} AS dist_m, {plane('h.lat', 'h.lon', 't.lat', 't.lon')} AS plane_m FROM pair0 r JOIN member h ON h.place_id = r.head JOIN member t ON t.place_id = r.tail",
    "named": f"SELECT * FROM pairn WHERE {similar('hn', 'tn', 60)}",
    "cand": "SELECT head, tail, 'near' AS kind, dist_m FROM near UNION ALL SELECT head, tail, 'name', dist_m FROM named",
    "wide_pair0": "SELECT x.head AS head, y.head AS tail FROM allnear x JOIN allnear y ON x.tail = y.tail AND x.head > y.head WHERE x.dist_m <= 2000 AND y.dist_m <= 2000 GROUP BY 1, 2",
    "wide_cand": f"SELECT head, tail, dist_m FROM allnear WHERE dist_m <= 2000 UNION ALL SELECT r.head, r.tail, {hav('h.lat', 'h.lon', 't.lat', 't.lon')} FROM wide_pair0 r JOIN member h ON h.place_id = r.head JOIN member t ON t.place_id = r.tail WHERE {similar('h.name', 't.name', 60)}",
    "plane_cand": f"SELECT head, tail, plane_m AS dist_m FROM allnear WHERE plane_m <= 1500 UNION ALL SELECT r.head, r.tail, {plane('h.lat', 'h.lon', 't.lat', 't.lon')} FROM (SELECT DISTINCT x.head AS head, y.head AS tail FROM allnear x JOIN allnear y ON x.tail = y.tail AND x.head > y.head WHERE x.plane_m <= 1500 AND y.plane_m <= 1500) r JOIN member h ON h.place_id = r.head JOIN member t ON t.place_id = r.tail WHERE {similar('h.name', 't.name', 60)}",
    "labelled": "SELECT c.*, coalesce(t.relation, 'unknown') AS relation FROM cand c LEFT JOIN truth t USING (head, tail)",
    "vec": f"SELECT vec_id AS bucket, list_transform(list_slice(embedding, 1, {fixed.WIDTH}), lambda x: x::DOUBLE) AS vector, count(*) OVER () AS n FROM embeddings",
    "tokrow": f"SELECT place_id, unnest(list_slice(list_concat({words('name')}, {words('category')}), 1, {fixed.SIDE})) AS word, generate_subscripts(list_slice(list_concat({words('name')}, {words('category')}), 1, {fixed.SIDE}), 1) AS pos FROM place",
    "tok": f"SELECT place_id, list(vector ORDER BY pos) AS toks FROM tokrow JOIN vec ON {bucket('word', 'n')} = bucket GROUP BY 1",
    "letter": f"SELECT place_id, list(vector ORDER BY pos) AS letters FROM (SELECT place_id, unnest(range(1, 9)) AS pos, geohash FROM geo8) JOIN vec ON {bucket('''concat('geohash ', substr(geohash, pos::INT, 1))''', 'n')} = bucket GROUP BY 1",
    "pv": f"SELECT tok.place_id, toks, {DuckSql().mean('toks', fixed.WIDTH)} AS mean, letters FROM tok JOIN letter USING (place_id)",
    "nearest": f"SELECT head, tail, row_number() OVER (PARTITION BY head ORDER BY round(dist_m, 3), tail) AS r FROM (SELECT m.place_id AS head, a.place_id AS tail, {hav('m.lat', 'm.lon', 'a.lat', 'a.lon')} AS dist_m FROM member m JOIN member a ON m.city = a.city AND m.place_id <> a.place_id AND abs(m.lat - a.lat) < 0.01) WHERE dist_m <= 300",
    "around": f"SELECT head, {DuckSql().mean('near', fixed.WIDTH)} AS N FROM (SELECT head, list(mean ORDER BY r) AS near FROM nearest JOIN pv ON pv.place_id = tail WHERE r <= 3 GROUP BY 1)",
    "stored": f"""SELECT *, CASE WHEN {bucket("concat_ws('/', 'r', model, run, head, tail)")} < aim THEN relation ELSE [{", ".join(repr(r) for r in RELATIONS)}][({bucket("concat_ws('/', 'o', model, run, head, tail)")} % 4 + 1)::INT] END AS predicted
        FROM (SELECT l.head, l.tail, l.relation, region FROM labelled l JOIN place ON place_id = head WHERE region IN {CITIES}), (VALUES {", ".join(f"('{m}', {r}, {STORED[m]})" for m in STORED for r in range(RUNS))}) g(model, run, aim)""",
    "runs": f"SELECT model, region, run, {prf('tp', 'n_pred', 'n_true')} FROM (SELECT model, region, run, count(*) FILTER (WHERE relation = predicted AND relation <> 'unknown') AS tp, count(*) FILTER (WHERE predicted <> 'unknown') AS n_pred, count(*) FILTER (WHERE relation <> 'unknown') AS n_true FROM stored GROUP BY ALL)",
    "summary": "SELECT model, region, count(*) AS runs, round(avg(f1), 8) AS mean, round(coalesce(stddev_samp(f1), 0.0), 6) AS sd FROM runs GROUP BY ALL",
    "edge": f"SELECT head, predicted AS relation, tail, ({bucket("concat_ws('/', 'p', model, head, tail)")} % 500 + 500) / 1000.0::DOUBLE AS prob, model FROM stored WHERE run = 0 AND predicted <> 'unknown' AND model IN ('full', 'concat_geo')",
    "same2": "SELECT head AS x, tail AS y, prob AS p, model FROM edge WHERE relation = 'same_as' UNION ALL SELECT tail, head, prob, model FROM edge WHERE relation = 'same_as'",
    "derived": "SELECT x AS head, 'part_of' AS relation, tail, max(p * prob) AS prob, s.model FROM same2 s JOIN edge e ON e.head = y AND e.relation = 'part_of' AND e.model = s.model WHERE x <> tail GROUP BY ALL",
    "ext": "SELECT head, relation, tail, prob, model, 'model' AS origin FROM edge UNION ALL SELECT d.head, d.relation, d.tail, d.prob, d.model, 'extended' FROM derived d WHERE NOT EXISTS (SELECT 1 FROM edge e WHERE e.head = d.head AND e.relation = d.relation AND e.tail = d.tail AND e.model = d.model)",
}


def _repair(source: str) -> dict[str, str]:
    """Tables that end in the repaired edges of ``source`` (head, relation, tail, prob, model, origin)."""
    s = source
    worse = "(w.prob > l.prob OR (w.prob = l.prob AND (w.tail < l.tail OR (w.tail = l.tail AND (w.relation < l.relation OR (w.relation = l.relation AND w.head < l.head))))))"
    return {
        f"{s}_inside": f"SELECT *, head AS member FROM {s} WHERE relation = 'part_of'",
        f"{s}_about": f"SELECT *, head AS member FROM {s} WHERE relation = 'same_as' UNION ALL SELECT *, tail FROM {s} WHERE relation = 'same_as'",
        f"{s}_equal": f"SELECT *, CASE WHEN head >= 1000000000 THEN tail ELSE head END AS member FROM {s} WHERE relation = 'same_as' AND (head >= 1000000000) <> (tail >= 1000000000)",
        f"{s}_lost1": f"SELECT DISTINCT l.head, l.relation, l.tail, l.model FROM {s}_inside w JOIN {s}_inside l ON w.member = l.member AND w.model = l.model WHERE {worse}",
        f"{s}_claims": f"SELECT * FROM {s}_inside UNION ALL SELECT * FROM {s}_about",
        f"{s}_lost2": f"SELECT DISTINCT l.head, l.relation, l.tail, l.model FROM {s}_equal w JOIN {s}_claims l ON w.member = l.member AND w.model = l.model WHERE {worse} UNION SELECT DISTINCT l.head, l.relation, l.tail, l.model FROM {s}_claims w JOIN {s}_equal l ON w.member = l.member AND w.model = l.model WHERE {worse}",
    }


def _gone(source: str, *lost: str) -> str:
    tests = " AND ".join(f"NOT EXISTS (SELECT 1 FROM {x} g WHERE g.head = e.head AND g.relation = e.relation AND g.tail = e.tail AND g.model = e.model)" for x in lost)
    return f"SELECT * FROM {source} e WHERE {tests}"


CTE["edge0"] = "SELECT head, relation, tail, prob, model, 'model' AS origin FROM edge"
CTE |= _repair("edge0") | _repair("ext")


# The same for the edges of every region, of the full model alone, and with planted equalities
# of anchors and members.
CTE["stored_any"] = f"""SELECT *, CASE WHEN {bucket("concat_ws('/', 'r', model, run, head, tail)")} < {STORED["full"]} THEN relation ELSE [{", ".join(repr(r) for r in RELATIONS)}][({bucket("concat_ws('/', 'o', model, run, head, tail)")} % 4 + 1)::INT] END AS predicted FROM (SELECT head, tail, relation, 'full' AS model, 0 AS run FROM labelled)"""
CTE["edge_any"] = CTE["edge"].replace("FROM stored ", "FROM stored_any ")
for _name in ("same2", "derived", "ext", "edge0"):
    _sql = CTE[_name]
    for _used in ("edge", "same2", "derived"):
        _sql = re.sub(rf"\b(FROM|JOIN) {_used}\b", rf"\1 {_used}_any", _sql)
    CTE[f"{_name}_any"] = _sql
CTE["planted_equal"] = f"""SELECT tail AS head, 'same_as' AS relation, head AS tail, ({bucket("concat_ws('/', 'f', head, tail)")} % 500 + 500) / 1000.0::DOUBLE AS prob, model, origin FROM SOURCE WHERE relation = 'part_of' AND {bucket("concat_ws('/', 'e', head, tail)")} < 50"""
for _name in ("edge0", "edge0_any"):
    CTE[f"{_name}_eq"] = f"SELECT head, relation, tail, prob, model, origin FROM {_name} UNION ALL " + CTE["planted_equal"].replace("SOURCE", _name)
del CTE["planted_equal"]
CTE |= _repair("edge0_any") | _repair("ext_any") | _repair("edge0_eq") | _repair("edge0_any_eq")
# Greedy repair, a few rounds of it: what no open edge beats stays, and what it beats goes.
_SIDES = "w.head AS wh, w.relation AS wr, w.tail AS wt, l.head AS lh, l.relation AS lr, l.tail AS lt"
CTE["fight"] = " UNION ".join(
    re.sub(r"SELECT DISTINCT l\.head, l\.relation, l\.tail, l\.model", f"SELECT DISTINCT {_SIDES}", part) for part in (CTE["edge0_any_lost1"], CTE["edge0_any_lost2"])
)
CTE["open_0"] = "SELECT head, relation, tail FROM edge0_any"
GREEDY_ROUNDS = 7
for _k in range(GREEDY_ROUNDS):
    _open = f"open_{_k}"
    CTE[f"live_{_k}"] = f"SELECT f.* FROM fight f JOIN {_open} w ON (w.head, w.relation, w.tail) = (wh, wr, wt) JOIN {_open} l ON (l.head, l.relation, l.tail) = (lh, lr, lt)"
    CTE[f"safe_{_k}"] = f"SELECT * FROM {_open} EXCEPT SELECT lh, lr, lt FROM live_{_k}"
    CTE[f"open_{_k + 1}"] = f"SELECT * FROM {_open} EXCEPT SELECT * FROM safe_{_k} EXCEPT SELECT lh, lr, lt FROM live_{_k} JOIN safe_{_k} w ON (w.head, w.relation, w.tail) = (wh, wr, wt)"
# equality through whole components, for the closure of the extension
CTE["reach"] = "SELECT x AS node, x AS other FROM same2_any UNION SELECT r.node, s.y FROM reach r JOIN same2_any s ON s.x = r.other"


def _geohash(precision: int, lat: str = "lat", lon: str = "lon") -> str:
    bits = 5 * precision
    nx, ny = (bits + 1) // 2, bits // 2
    x = f"greatest(0, least(floor(({lon} - -180.0) / 360.0 * {float(1 << nx)})::BIGINT, {(1 << nx) - 1}))"
    y = f"greatest(0, least(floor(({lat} - -90.0) / 180.0 * {float(1 << ny)})::BIGINT, {(1 << ny) - 1}))"
    letters = []
    for k in range(precision):
        digit = []
        for b in range(5):
            at = 5 * k + b
            axis, left = ("gx", nx - 1 - at // 2) if at % 2 == 0 else ("gy", ny - 1 - at // 2)
            digit.append(f"((({axis} >> {left}) & 1) << {4 - b})")
        letters.append(f"substr('{GEOHASH_ALPHABET}', ({' + '.join(digit)} + 1)::INT, 1)")
    return f"SELECT place_id, {' || '.join(letters)} AS geohash FROM (SELECT place_id, {x} AS gx, {y} AS gy FROM place)"


for _p in range(5, 10):
    CTE[f"geo{_p}"] = _geohash(_p)


def q(final: str) -> str:
    """``final`` with all tables it needs, in order."""

    def needed(sql: str) -> list[str]:
        return [n for n in CTE if re.search(rf"\b{n}\b", sql)]

    order: list[str] = []

    def visit(name: str) -> None:
        if name not in order:
            for n in needed(CTE[name]):
                if n != name:
                    visit(n)
            order.append(name)

    for n in needed(final):
        visit(n)
    return ("WITH RECURSIVE " + ",\n".join(f"{n} AS {'MATERIALIZED ' if n.startswith(('open_', 'live_', 'safe_', 'fight')) else ''}({CTE[n]})" for n in order) + "\n" if order else "") + final


def _words_sql(r: str) -> list[str]:
    return [f"(SELECT vector FROM vec WHERE bucket = {bucket(repr(w), 'n')})" for w in fixed.relation_words()[r]]


def scores(model: str, source: str = "cand", places: str = "pv", others: str = "around") -> str:
    """Fixed-weight scoring: the forward pass rendered for DuckDB."""
    d = DuckSql()
    columns = {c: c for c in ("H", "T", "MH", "MT", "GH", "GT", "P", "S", "G", "N", "delta")}
    marks = [d.array([d.vector(fixed.bias(k, fixed.WIDTH))]) for k in (1, 2)]
    s = fixed.Scores(d, columns)
    if model in ("content_masking", "triple_binary", "prompted", "siamese"):
        s = _WithWords(d, columns)
    near = f"LEFT JOIN {others} USING (head)" if model == "concat_geo" else ""
    n = f", coalesce(N, {d.vector([0.0] * fixed.WIDTH)}) AS N" if near else ""
    base = f"SELECT c.head, c.tail, h.toks AS H, t.toks AS T, h.mean AS MH, t.mean AS MT, h.letters AS GH, t.letters AS GT, least(dist_m / 1500.0, 1.0::DOUBLE) AS delta{n} FROM {source} c JOIN {places} h ON h.place_id = c.head JOIN {places} t ON t.place_id = c.tail {near}"
    base = f"SELECT *, list_concat(list_concat({marks[0]}, H), list_concat({marks[1]}, T)) AS P FROM ({base})"
    if model in ("full", "dot"):
        base = f"SELECT *, {s.attended('P')} AS S, {s.distance()} AS G FROM ({base})"
    if isinstance(s, _WithWords):
        base = f"SELECT * FROM ({base}), ({s.table()})"
    logits = s.logits(model)
    base = f"SELECT head, tail, {d.softmax('z')} AS p FROM (SELECT head, tail, {logits} AS z FROM ({base}))"
    names = ", ".join(repr(r) for r in RELATIONS)
    return q(f"SELECT head, tail, [{names}][list_position(p, list_max(p))] AS predicted, round(list_max(p), 6) AS prob FROM ({base})")


class _WithWords(fixed.Scores):
    """Scores whose relation words are columns of a one-row table instead of literals."""

    def __init__(self, d, columns):
        super().__init__(d, columns)
        self.rel = {r: [_Name(f"{r}_{k}") for k in range(len(ws))] for r, ws in fixed.relation_words().items()}
        plain = d.vector
        d.vector = lambda v: v.name if isinstance(v, _Name) else v if isinstance(v, str) else plain(v)

    def table(self) -> str:
        return "SELECT " + ", ".join(f"{sql} AS {r}_{k}" for r in self.rel for k, sql in enumerate(_words_sql(r)))

    def content_masking(self) -> str:
        d = self.d
        keep = d.vector
        # the mean of a relation's words is an expression here, not a literal
        real = super().content_masking

        def vector(v):
            if isinstance(v, list) and v and isinstance(v[0], _Sum):
                return d.scale(d.add(d.add(*v[0].names[:2]), v[0].names[2]), d.number(1 / 3))
            return keep(v)

        d.vector = vector
        try:
            return real()
        finally:
            d.vector = keep


class _Name:
    """A column that stands for a literal vector; summing entries keeps track of the names."""

    def __init__(self, name: str):
        self.name = name

    def __getitem__(self, i: int) -> _Sum:
        return _Sum([self.name])


class _Sum:
    def __init__(self, names: list[str]):
        self.names = names

    def __radd__(self, other):
        return self if other == 0 else _Sum(other.names + self.names)

    def __add__(self, other):
        return _Sum(self.names + other.names)

    def __truediv__(self, n):
        return self


def _w(seed: int, i: str, j: str, columns: int) -> str:
    """Entry (i, j) of a weight matrix with so many columns, by its rule."""
    return f"(((31 * {i} + 17 * {j} + {7 * seed}) % 101 - 50) / 100.0::DOUBLE / sqrt({columns}.0::DOUBLE) * 3)"


def _logit(model: str, seed: int, parts: str, width: int) -> str:
    """Two layers over rows ``head, tail, c, x`` of the table ``parts``: the power of each logit."""
    mean, spread = fixed.CENTRES[model]
    at = lambda values: "CASE k " + " ".join(f"WHEN {k} THEN {v!r}::DOUBLE" for k, v in enumerate(values)) + " END"
    hidden = f"SELECT head, tail, r, tanh(sum(x * {_w(seed, 'r', 'c', width)}) + any_value({_w(seed + 1, '0', 'r', fixed.HIDDEN)})) AS h FROM {parts}, (SELECT unnest(range({fixed.HIDDEN})) AS r) GROUP BY ALL"
    logit = f"SELECT head, tail, k, sum(h * {_w(seed + 2, 'k', 'r', fixed.HIDDEN)}) + any_value({_w(seed + 3, '0', 'k', len(RELATIONS))}) AS z FROM ({hidden}), (SELECT unnest(range({len(RELATIONS)})) AS k) GROUP BY ALL"
    return f"SELECT head, tail, k, exp((z - avg(z) OVER (PARTITION BY head, tail) - {at(mean)}) / {at(spread)}) AS e FROM ({logit})"


_NAMES = "CASE k " + " ".join(f"WHEN {k} THEN '{r}'" for k, r in enumerate(RELATIONS)) + " END"


def _read_out(model: str, seed: int, parts: str, width: int) -> str:
    return f"SELECT head, tail, arg_max({_NAMES}, e) AS predicted, round(max(e) / sum(e), 6) AS prob FROM ({_logit(model, seed, parts, width)}) GROUP BY ALL"


def _per_relation_prob(model: str, seed: int, parts: str, width: int) -> str:
    return f"SELECT head, tail, {_NAMES} AS relation, round(e / sum(e) OVER (PARTITION BY head, tail), 6) AS prob FROM ({_logit(model, seed, parts, width)})"


_DIM = f"(SELECT unnest(range({fixed.WIDTH})) AS c)"
# The tokens of a pair row by row, class marker first, and what self-attention makes of them.
CTE |= {
    "said": "SELECT c.head, c.tail, least(dist_m / 1500.0, 1.0::DOUBLE) AS delta, h.toks AS ht, t.toks AS tt FROM cand c JOIN pv h ON h.place_id = c.head JOIN pv t ON t.place_id = c.tail",
    "spoken": f"""SELECT head, tail, 0 AS i, list({_w(1, '0', 'c', fixed.WIDTH)} ORDER BY c) AS v FROM said, {_DIM} GROUP BY ALL
        UNION ALL SELECT head, tail, generate_subscripts(ht, 1), unnest(ht) FROM said
        UNION ALL SELECT head, tail, any_value(len(ht)) + 1, list({_w(2, '0', 'c', fixed.WIDTH)} ORDER BY c) FROM said, {_DIM} GROUP BY head, tail
        UNION ALL SELECT head, tail, len(ht) + 1 + generate_subscripts(tt, 1), unnest(tt) FROM said""",
    "heard": f"SELECT a.head, a.tail, a.i, c, any_value(a.v[c + 1]) + sum(exp(list_dot_product(a.v, b.v) / sqrt({fixed.WIDTH}.0::DOUBLE)) * b.v[c + 1]) / sum(exp(list_dot_product(a.v, b.v) / sqrt({fixed.WIDTH}.0::DOUBLE))) AS s FROM spoken a JOIN spoken b USING (head, tail), {_DIM} GROUP BY a.head, a.tail, a.i, c",
    "heard0": f"SELECT a.head, a.tail, c, any_value(a.v[c + 1]) + sum(exp(list_dot_product(a.v, b.v) / sqrt({fixed.WIDTH}.0::DOUBLE)) * b.v[c + 1]) / sum(exp(list_dot_product(a.v, b.v) / sqrt({fixed.WIDTH}.0::DOUBLE))) AS x FROM spoken a JOIN spoken b USING (head, tail), {_DIM} WHERE a.i = 0 GROUP BY a.head, a.tail, c",
    "far": f"SELECT head, tail, g, delta * {_w(11, '0', 'g', fixed.D_GEO)} + {_w(12, '0', 'g', fixed.D_GEO)} AS x FROM said, (SELECT unnest(range({fixed.D_GEO})) AS g)",
    # additive attention: tanh of the scores of token and distance, each through its own matrix
    "far_part": f"SELECT head, tail, sum({_w(23, '0', f'({fixed.WIDTH} + r)', 2 * fixed.WIDTH)} * {_w(22, 'r', 'g', fixed.D_GEO)} * x) AS e FROM far, (SELECT unnest(range({fixed.WIDTH})) AS r) GROUP BY ALL",
    "near_part": f"SELECT head, tail, i, sum({_w(23, '0', 'r', 2 * fixed.WIDTH)} * {_w(21, 'r', 'c', fixed.WIDTH)} * s) AS e FROM heard, (SELECT unnest(range({fixed.WIDTH})) AS r) GROUP BY ALL",
    "told": "SELECT n.head, n.tail, n.i, exp(tanh(n.e + f.e)) AS w FROM near_part n JOIN far_part f USING (head, tail)",
    "full_parts": f"SELECT h.head, h.tail, c, sum(w * s) / sum(w) AS x FROM heard h JOIN told USING (head, tail, i) GROUP BY h.head, h.tail, c UNION ALL SELECT head, tail, {fixed.WIDTH} + g, x FROM far",
    "geo_parts": f"SELECT head, tail, c, x FROM heard0 UNION ALL SELECT head, tail, {fixed.WIDTH} + g, x FROM far UNION ALL SELECT said.head, said.tail, {fixed.WIDTH + fixed.D_GEO} + c, coalesce(N[c + 1], 0.0::DOUBLE) FROM said LEFT JOIN around USING (head), {_DIM}",
}
_RANKED = "SELECT p.*, row_number() OVER (PARTITION BY head, relation ORDER BY prob DESC, tail) AS r FROM relation_prob p"
CTE["relation_prob"] = _per_relation_prob("full", 31, "full_parts", fixed.WIDTH + fixed.D_GEO)
# The same over whole places: name, category and address (no pair here exceeds 128 tokens).
_WHOLE = ["tokrow", "tok", "pv", "around", "said", "spoken", "heard", "heard0", "far", "far_part", "near_part", "told", "full_parts", "geo_parts"]
for _name in _WHOLE:
    CTE[f"{_name}_whole"] = re.sub(rf"\b({'|'.join(_WHOLE)})\b(?=[\s.,)]|$)(?! AS\b)", r"\1_whole", CTE[_name]) if _name != "tokrow" else CTE[_name].replace(f", 1, {fixed.SIDE})", ", 1, 125)").replace(words("category"), f"list_concat({words('category')}, {words('address')})")
#: The full model and the concatenating one by their formulas in long form, apart from the
#: expressions that Spark runs.
LONG = {
    "full": q(_read_out("full", 31, "full_parts", fixed.WIDTH + fixed.D_GEO)),
    "concat_geo": q(_read_out("concat_geo", 91, "geo_parts", 2 * fixed.WIDTH + fixed.D_GEO)),
    "full_whole": q(_read_out("full", 31, "full_parts_whole", fixed.WIDTH + fixed.D_GEO)),
    "concat_geo_whole": q(_read_out("concat_geo", 91, "geo_parts_whole", 2 * fixed.WIDTH + fixed.D_GEO)),
}


def _md5_order(*parts: str) -> str:
    return f"md5(concat_ws('/', '1', {', '.join(parts)}))"


def _split(source: str) -> str:
    ranked = f"SELECT *, row_number() OVER (PARTITION BY relation ORDER BY {_md5_order('head', 'tail')}, head, tail) AS r, count(*) OVER (PARTITION BY relation) AS n FROM {source}"
    return f"SELECT *, CASE WHEN 1000 * (2 * r - 1) < 1000 * n THEN 'train' WHEN 1000 * (2 * r - 1) < 1400 * n THEN 'valid' ELSE 'test' END AS split FROM ({ranked})"


def _sample(source: str, key: str, label: str, k: int) -> str:
    ranked = f"SELECT *, row_number() OVER (PARTITION BY {label} ORDER BY {_md5_order(key)}, {key}) AS r, count(*) FILTER (WHERE {label} = 1) OVER () AS pos FROM {source}"
    return f"SELECT * FROM ({ranked}) WHERE {label} = 1 OR r <= {k} * pos"


def _attributes(parts: list[tuple[str, str]]) -> str:
    return "concat_ws(' ', " + ", ".join(f"CASE WHEN {c} <> '' THEN 'COL {n} VAL ' || {c} END" for n, c in parts) + ")"


def _per_relation(model: str, step: str, edges: str) -> str:
    truth = f"SELECT t.head, t.relation, t.tail FROM truth t JOIN place ON place_id = t.head WHERE region IN {CITIES}"
    return f"SELECT '{model}' AS model, '{step}' AS step, relation, f1 FROM (SELECT relation, {prf('tp', 'n_pred', 'n_true')} FROM (SELECT relation, count(*) FILTER (WHERE p IS NOT NULL AND t IS NOT NULL) AS tp, count(p) AS n_pred, count(t) AS n_true FROM (SELECT DISTINCT head, relation, tail, 1 AS p FROM ({edges}) WHERE model = '{model}') FULL JOIN (SELECT *, 1 AS t FROM ({truth})) USING (head, relation, tail) GROUP BY relation))"


_EDGE = "head, relation, tail, round(prob, 6) AS prob, origin"

ORACLES: dict[str, str] = {
    "w01_dataset_stats": q("SELECT region, count(*) AS places, count(*) FILTER (WHERE is_anchor = 1) AS anchors, round(100 * count(category) / count(*)::DOUBLE, 4) AS category_pct, round(100 * count(address) / count(*)::DOUBLE, 4) AS address_pct FROM place GROUP BY region"),
    "w01_triples": q(f"SELECT region, relation, split, count(*) AS n FROM (SELECT s.*, place.region FROM ({_split('truth')}) s JOIN place ON place_id = head) GROUP BY GROUPING SETS ((region, relation, split), (region, relation), (relation), ())"),
    "w02_negative_sample_k5": q(f"SELECT place_id, is_anchor FROM ({_sample('place', 'place_id', 'is_anchor', 5)})"),
    "w02_k_sweep": " UNION ALL ".join(f"SELECT count(*) FILTER (WHERE toxic = 1) AS positives, count(*) FILTER (WHERE toxic = 0) AS negatives, {k} AS k FROM ({_sample('labels', 'doc_id', 'toxic', k)})" for k in (1, 3, 5, 7, 10)),
    "w03_anchor_scores_fixed": (lambda d: q(f"SELECT place_id, round({d.sigmoid1('z[1]')}, 6) AS prob FROM (SELECT place_id, {fixed.Scores(d, {}).head('mean', fixed.WIDTH, 101, 1)} AS z FROM pv)"))(DuckSql()),
    "w03_anchor_prf": q(f"SELECT region, {prf('tp', 'n_pred', 'n_true')} FROM (SELECT region, count(*) FILTER (WHERE y = 1 AND s = 1) AS tp, count(*) FILTER (WHERE s = 1) AS n_pred, count(*) FILTER (WHERE y = 1) AS n_true FROM (SELECT region, is_anchor AS y, CASE WHEN {bucket("concat_ws('/', 'a', place_id)")} < 940 THEN is_anchor ELSE 1 - is_anchor END AS s FROM place) GROUP BY region)"),
    "w04_weighted_bce": q(f"SELECT round(avg(CASE WHEN is_anchor = 1 THEN -a * ln(p) ELSE -b * ln(1 - p) END), 6) AS loss, a AS alpha, b AS beta FROM (SELECT is_anchor, ({bucket("concat_ws('/', 'b', place_id)")} + 0.5::DOUBLE) / 1000.0::DOUBLE AS p FROM place), (VALUES (1, 1), (2, 1), (5, 1)) g(a, b) GROUP BY a, b"),
    "w05_near_pairs": q("SELECT head, tail, round(dist_m, 3) AS dist_m FROM near"),
    "w05_similar_names": q("SELECT head, tail, anchor FROM named"),
    "w05_candidates": q("SELECT head, tail, kind, round(dist_m, 3) AS dist_m FROM cand"),
    "w05_quality": q("SELECT c AS n_candidates, am AS n_anchor_member, t AS n_truth, round(k / t::DOUBLE, 6) AS recall, round(c / am::DOUBLE, 6) AS reduction FROM (SELECT (SELECT count(*) FROM cand) AS c, (SELECT count(*) FROM anchor) * (SELECT count(*) FROM member) AS am, (SELECT count(*) FROM truth) AS t, (SELECT count(*) FROM truth SEMI JOIN cand USING (head, tail)) AS k)"),
    "w06_thresholds": q(f"SELECT round(max(CASE WHEN relation <> 'same_as' THEN {hav('h.lat', 'h.lon', 't.lat', 't.lon')} END), 3) AS d_th, round(min(CASE WHEN relation = 'same_as' THEN 1.0::DOUBLE - levenshtein(h.name, t.name) / greatest(length(h.name), length(t.name))::DOUBLE END), 6) AS sim_th FROM truth JOIN place h ON h.place_id = head JOIN place t ON t.place_id = tail"),
    "w06_dth_curve": q("SELECT d_th, count(*) AS pairs, count(t.head) AS truth_pairs FROM allnear a JOIN (SELECT unnest([50, 100, 250, 500, 1000, 1500, 2000])::INT AS d_th) ON dist_m <= d_th LEFT JOIN (SELECT head, tail FROM truth WHERE relation <> 'same_as') t ON t.head = a.head AND t.tail = a.tail GROUP BY d_th"),
    "w06_simth_curve": q("SELECT count(*) AS pairs, count(t.head) AS truth_pairs, s AS sim_percent FROM pairn a JOIN (SELECT unnest([40, 50, 60, 70, 80])::INT AS s) ON 100 * (greatest(length(hn), length(tn)) - levenshtein(hn, tn)) >= s * greatest(length(hn), length(tn)) LEFT JOIN (SELECT head, tail FROM truth WHERE relation = 'same_as') t ON t.head = a.head AND t.tail = a.tail GROUP BY s"),
    "w07_metric_diff": q(f"SELECT dist_m <= 1500 AS haversine, plane_m <= 1500 AS plane, deg <= {1500 / 111195.0!r}::DOUBLE AS degrees, count(*) AS n FROM allnear WHERE dist_m <= 1500 OR plane_m <= 1500 OR deg <= {1500 / 111195.0!r}::DOUBLE GROUP BY ALL"),
    "w07_similarity_diff": q(f"SELECT e AS edit, j AS jaccard, count(*) AS n FROM (SELECT {similar('hn', 'tn', 60)} AS e, len(list_intersect(a, b)) * 100 >= 60 * len(list_distinct(list_concat(a, b))) AS j FROM (SELECT hn, tn, list_distinct({words('hn')}) AS a, list_distinct({words('tn')}) AS b FROM pairn)) WHERE e OR j GROUP BY ALL"),
    "w08_split": q(f"SELECT head, tail, relation, split FROM ({_split('labelled')})"),
    "w08_split_ratio": q(f"SELECT relation, split, count(*) AS n FROM ({_split('labelled')}) GROUP BY ALL"),
    "w08_corrupted": q(f"SELECT head, relation, tail, 1 AS label FROM truth UNION ALL SELECT head, r, tail, 0 FROM (SELECT t.head, t.tail, r, row_number() OVER (PARTITION BY t.head, t.tail ORDER BY {_md5_order('head', 'tail', 'r')}) AS k FROM truth t, (SELECT unnest([{', '.join(repr(r) for r in RELATIONS)}]) AS r) WHERE r <> relation) WHERE k <= 3"),
    **{f"w09_{m}_scores": LONG.get(m) or scores(m) for m in fixed.MODELS if m not in ("dot", "no_interaction")},
    "w09_runs": q("SELECT * FROM runs"),
    "w09_summary": q("SELECT * FROM summary"),
    "w09_gain": q("SELECT region, round(100 * (max(mean) FILTER (WHERE model = 'full') - max(mean) FILTER (WHERE model <> 'full')), 6) AS gain FROM summary GROUP BY region"),
    "w10_ttest": q("SELECT round((a.m - b.m) / sqrt(a.v / a.n + b.v / b.n), 6) AS t, round(pow(a.v / a.n + b.v / b.n, 2) / (pow(a.v / a.n, 2) / (a.n - 1) + pow(b.v / b.n, 2) / (b.n - 1)), 6) AS dof FROM (SELECT count(*) AS n, avg(f1) AS m, var_samp(f1) AS v FROM runs WHERE model = 'full') a, (SELECT count(*) AS n, avg(f1) AS m, var_samp(f1) AS v FROM runs WHERE model = 'concat_geo') b"),
    "w11_attn_additive": LONG["full"],
    "w11_attn_dot": scores("dot"),
    "w11_euclid": scores("full", "plane_cand"),
    "w11_no_gt": scores("no_interaction"),
    "w11_no_gt_ge": scores("pair_multiclass"),
    "w11_delta": q("SELECT s.model, s.region, round(100 * (s.mean - b.mean), 6) AS delta FROM summary s JOIN summary b ON b.region = s.region AND b.model = 'full' WHERE s.model IN ('full', 'concat_geo', 'pair_multiclass')"),
    "w13_per_relation": q(" UNION ALL ".join(_per_relation(m, step, e) for m in ("concat_geo", "full") for step, e in (("base", "SELECT * FROM edge0"), ("extended", "SELECT * FROM ext"), ("repaired", _gone("ext", "ext_lost1", "ext_lost2"))))),
    "w13_confusion": q(f"SELECT relation, {', '.join(f'''count(*) FILTER (WHERE predicted = '{r}') AS {r}''' for r in RELATIONS)} FROM stored WHERE model = 'full' AND run = 0 GROUP BY relation"),
    "w14_extend": q(f"SELECT {_EDGE} FROM ext WHERE model = 'full'"),
    "w15_repair_containers": q(f"SELECT {_EDGE} FROM ({_gone('edge0', 'edge0_lost1')}) WHERE model = 'full'"),
    "w15_repair_anchor": q(f"SELECT {_EDGE} FROM ({_gone('edge0_eq', 'edge0_eq_lost2')}) WHERE model = 'full'"),
    "w15_repair_anchor_all": q(f"SELECT {_EDGE} FROM ({_gone('edge0_any_eq', 'edge0_any_eq_lost2')})"),
    "w14_extend_all": q(f"SELECT {_EDGE} FROM ext_any"),
    "w14_extend_closure": q("SELECT DISTINCT head, relation, tail, 'model' AS origin FROM edge_any UNION ALL SELECT DISTINCT r.node, 'part_of', e.tail, 'extended' FROM reach r JOIN edge_any e ON e.head = r.other AND e.relation = 'part_of' WHERE r.node <> r.other AND r.node <> e.tail AND NOT EXISTS (SELECT 1 FROM edge_any x WHERE x.head = r.node AND x.relation = 'part_of' AND x.tail = e.tail)"),
    "w15_repair_containers_all": q(f"SELECT {_EDGE} FROM ({_gone('edge0_any', 'edge0_any_lost1')})"),
    "w15_refine_all": q(f"SELECT {_EDGE} FROM ({_gone('ext_any', 'ext_any_lost1', 'ext_any_lost2')})"),
    "w15_greedy": q(f"SELECT {_EDGE} FROM edge0_any SEMI JOIN ({' UNION ALL '.join(f'SELECT * FROM safe_{k}' for k in range(GREEDY_ROUNDS))}) kept USING (head, relation, tail)"),
    "w15_refine": q(f"SELECT {_EDGE} FROM ({_gone('ext', 'ext_lost1', 'ext_lost2')}) WHERE model = 'full'"),
    "m20a_tail_ranking": q(f"SELECT relation, count(*) AS n, round(avg(1.0::DOUBLE / r), 6) AS mrr, round(avg((r <= 1)::INT), 6) AS hits1, round(avg((r <= 3)::INT), 6) AS hits3 FROM ({_RANKED}) JOIN truth USING (head, relation, tail) GROUP BY relation"),
    "o26_confusion": q(f"SELECT relation, {', '.join(f"count(*) FILTER (WHERE predicted = '{r}') AS {r}" for r in RELATIONS)} FROM (SELECT head, tail, relation FROM labelled) JOIN ({_read_out('full', 31, 'full_parts', fixed.WIDTH + fixed.D_GEO)}) USING (head, tail) GROUP BY relation"),
    "o27_prf": q(f"SELECT relation, {prf('tp', 'n_pred', 'n_true')} FROM (SELECT k.relation, count(*) FILTER (WHERE l.relation = k.relation AND predicted = k.relation) AS tp, count(*) FILTER (WHERE predicted = k.relation) AS n_pred, count(*) FILTER (WHERE l.relation = k.relation) AS n_true FROM (SELECT head, tail, relation FROM labelled) l JOIN ({_read_out('full', 31, 'full_parts', fixed.WIDTH + fixed.D_GEO)}) USING (head, tail), (SELECT unnest(['part_of', 'same_as', 'serves']) AS relation) k GROUP BY k.relation)"),
    "w12_presets": q(f"SELECT preset, count(*) AS pairs, sum(layers * (3 * n * width * width + 2 * n * n * width) + n * 64 * width)::BIGINT AS multiply_adds FROM (SELECT least(h.n + t.n + 3, 128) AS n FROM cand JOIN (SELECT place_id, len({words("concat_ws(' ', name, category, address)")}) AS n FROM place) h ON h.place_id = head JOIN (SELECT place_id, len({words("concat_ws(' ', name, category, address)")}) AS n FROM place) t ON t.place_id = tail), (VALUES ('base', 1, 24), ('small', 1, 12), ('alt', 1, 24), ('large', 2, 40)) p(preset, layers, width) GROUP BY preset"),
    "w23_address_masking": q(f"SELECT relation, masked, count(*) AS pairs, count(*) FILTER (WHERE len(list_intersect(list_distinct(own), list_distinct(anchor_words))) = len(list_distinct(anchor_words))) AS named FROM (SELECT l.relation, masked, list_concat(list_concat({words('h.name')}, {words('h.category')}), CASE WHEN {bucket("concat('mask/', h.place_id)", '100')} < masked THEN [] ELSE {words('h.address')} END) AS own, {words('t.name')} AS anchor_words FROM labelled l JOIN place h ON h.place_id = l.head JOIN place t ON t.place_id = l.tail, (SELECT unnest([0, 20, 40, 60, 80, 100])::INT AS masked) WHERE l.kind = 'near') GROUP BY ALL"),
    "w18_encoder_work": q(f"SELECT unnest(['pair', 'per_relation', 'siamese']) AS kind, unnest([n, 4 * n, 4 * n + tails]) AS calls, unnest([sq, 4 * sqr, 4 * sqh + sqt])::BIGINT AS squared_tokens FROM (SELECT count(*) AS n, sum(pow(h.n + t.n + 3, 2))::BIGINT AS sq, sum(pow(h.n + t.n + 7, 2))::BIGINT AS sqr, sum(pow(h.n + 6, 2))::BIGINT AS sqh FROM cand JOIN (SELECT place_id, len({words("concat_ws(' ', name, category, address)")}) AS n FROM place) h ON h.place_id = head JOIN (SELECT place_id, len({words("concat_ws(' ', name, category, address)")}) AS n FROM place) t ON t.place_id = tail), (SELECT count(*) AS tails, sum(pow(len({words("concat_ws(' ', name, category, address)")}) + 2, 2))::BIGINT AS sqt FROM place SEMI JOIN (SELECT tail AS place_id FROM cand) USING (place_id))"),
    "w19_inside": q("SELECT e.tail AS anchor, a.name AS anchor_name, count(DISTINCT e.head) AS members FROM edge e JOIN place a ON a.place_id = e.tail AND a.is_anchor = 1 AND a.category = 'museum' WHERE e.model = 'full' AND relation = 'part_of' AND EXISTS (SELECT 1 FROM place m WHERE m.place_id = e.head AND m.category = 'restaurant') GROUP BY ALL"),
    "w19_attached": q("SELECT e.tail AS anchor, a.name AS anchor_name, count(DISTINCT e.head) AS members FROM edge e JOIN place a ON a.place_id = e.tail AND a.is_anchor = 1 AND a.category = 'mall' WHERE e.model = 'full' AND relation = 'serves' AND EXISTS (SELECT 1 FROM place m WHERE m.place_id = e.head AND m.category = 'parking') GROUP BY ALL"),
    "w19_inside_all": q("SELECT e.tail AS anchor, a.name AS anchor_name, count(DISTINCT e.head) AS members FROM edge_any e JOIN place a ON a.place_id = e.tail AND a.is_anchor = 1 AND a.category = 'museum' WHERE e.model = 'full' AND relation = 'part_of' AND EXISTS (SELECT 1 FROM place m WHERE m.place_id = e.head AND m.category = 'restaurant') GROUP BY ALL"),
    "w19_attached_all": q("SELECT e.tail AS anchor, a.name AS anchor_name, count(DISTINCT e.head) AS members FROM edge_any e JOIN place a ON a.place_id = e.tail AND a.is_anchor = 1 AND a.category = 'mall' WHERE e.model = 'full' AND relation = 'serves' AND EXISTS (SELECT 1 FROM place m WHERE m.place_id = e.head AND m.category = 'parking') GROUP BY ALL"),
    "w19_nearby": q(f"SELECT place_id, round(dist_m, 3) AS dist_m, row_number() OVER (ORDER BY round(dist_m, 3), place_id)::INT AS rank FROM (SELECT p.place_id, {hav('p.lat', 'p.lon', 'a.lat', 'a.lon')} AS dist_m FROM place p, anchor a WHERE a.sk = 2) WHERE dist_m <= 800 ORDER BY 3 LIMIT 20"),
    "w21_polygon_recall": q(f"SELECT noise, count(*) AS members, count(*) FILTER (WHERE x >= -half AND x < half AND y >= -half AND y < half) AS inside FROM (SELECT noise, a.radius * 0.8973::DOUBLE / 111195.0 AS half, p.lon + ({bucket("concat_ws('/', 'x', p.place_id)")} - 500) / 500.0::DOUBLE * noise / 111195.0 - a.lon AS x, p.lat + ({bucket("concat_ws('/', 'y', p.place_id)")} - 500) / 500.0::DOUBLE * noise / 111195.0 - a.lat AS y FROM planted p JOIN anchor a ON a.sk = p.home, (SELECT unnest([0, 50, 100, 200])::INT AS noise) WHERE role < 5) GROUP BY noise"),
    "w22_dth_stability": q(f"SELECT d_th, f1 AS f1_strict, f1_with_unknown, pairs FROM (SELECT d_th, pairs, f1_with_unknown, {prf('tp', 'n_pred', 'n_true')} FROM (SELECT d_th, count(*) AS pairs, round(avg((relation = predicted)::INT), 6) AS f1_with_unknown, count(*) FILTER (WHERE relation = predicted AND relation <> 'unknown') AS tp, count(*) FILTER (WHERE predicted <> 'unknown') AS n_pred, count(*) FILTER (WHERE relation <> 'unknown') AS n_true FROM (SELECT *, CASE WHEN {bucket("concat_ws('/', 's', head, tail)")} < 880 THEN relation ELSE [{', '.join(repr(r) for r in RELATIONS)}][({bucket("concat_ws('/', 't', head, tail)")} % 4 + 1)::INT] END AS predicted FROM (SELECT c.*, coalesce(t.relation, 'unknown') AS relation FROM wide_cand c LEFT JOIN truth t USING (head, tail))) JOIN (SELECT unnest([500, 1000, 1500, 2000])::INT AS d_th) ON dist_m <= d_th GROUP BY d_th))"),
    "w24_doc_same_as": "SELECT doc_id AS head, 'same_as' AS relation, f AS tail FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS f FROM documents) WHERE doc_id <> f",
    "w25_passage_part_of": "SELECT doc_id, item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)",
    "w26_serialize": q(f"SELECT place_id, {_attributes([('address', 'address'), ('category', 'category'), ('name', 'name')])} AS said FROM place UNION ALL SELECT 2000000000 + c_custkey, {_attributes([('name', 'c_name'), ('segment', 'c_mktsegment')])} FROM customer"),
    "w26_pair_tokens": q(f"SELECT head, tail, array_to_string(list_slice(list_concat(['[CLS]'], list_concat(list_concat(h.w, ['[SEP]']), list_concat(t.w, ['[SEP]']))), 1, 24), ' ') AS tokens FROM cand JOIN (SELECT place_id, {words("concat_ws(' ', name, category, address)")} AS w FROM place) h ON h.place_id = head JOIN (SELECT place_id, {words("concat_ws(' ', name, category, address)")} AS w FROM place) t ON t.place_id = tail"),
    "w26_turn_pairs": f"SELECT conv_id, turn, least(len({words('text')}) + len({words('after')}) + 3, 128)::INT AS n_tokens FROM (SELECT conv_id, turn, text, lead(text) OVER (PARTITION BY conv_id ORDER BY turn) AS after FROM conversations) WHERE after IS NOT NULL",
    "w27_geohash8": q("SELECT place_id, geohash FROM geo8"),
    "w27_geohash_groups": q(" UNION ALL ".join(f"SELECT count(*) AS cells, max(n) AS fullest, {p} AS precision FROM (SELECT geohash, count(*) AS n FROM geo{p} GROUP BY 1)" for p in range(5, 10))),
    "w28_graph_degrees": "SELECT l_suppkey, count(DISTINCT l_partkey) AS degree FROM lineitem GROUP BY 1",
    "w28_translation_scores": (lambda d: q(f"SELECT l_suppkey, count(*) AS n, round(avg(({fixed.Scores(d, {'MH': 'h.vector', 'MT': 't.vector'}).translation()})[1]), 6) AS score FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) JOIN vec h ON h.bucket = l_partkey % h.n JOIN vec t ON t.bucket = (l_suppkey * 7 + 3) % t.n GROUP BY 1"))(DuckSql()),
    "w16_attention_weights": (lambda d, s: q(f"SELECT head, tail, (unnest(range(len(w))))::INT AS pos, round(unnest(w), 6) AS weight FROM (SELECT head, tail, {s.attention()} AS w FROM (SELECT *, {s.attended('P')} AS S, {s.distance()} AS G FROM (SELECT head, tail, least(dist_m / 1500.0, 1.0::DOUBLE) AS delta, list_concat(list_concat({d.array([d.vector(fixed.bias(1, fixed.WIDTH))])}, h.toks), list_concat({d.array([d.vector(fixed.bias(2, fixed.WIDTH))])}, t.toks)) AS P FROM cand JOIN pv h ON h.place_id = head JOIN pv t ON t.place_id = tail WHERE tail = 1000000000)))"))(*(lambda d: (d, fixed.Scores(d, {c: c for c in ("S", "G", "P", "delta")})))(DuckSql())),
}
ORACLES["w26_pair_tokens_whole"] = ORACLES["w26_pair_tokens"].replace("1, 24)", "1, 128)")
for _model in fixed.MODELS:
    if f"w09_{_model}_scores" in ORACLES:
        ORACLES[f"w09_{_model}_scores_whole"] = scores(_model, places="pv_whole", others="around_whole")
ORACLES["w09_full_scores_whole"] = LONG["full_whole"]
ORACLES["w09_concat_geo_scores_whole"] = LONG["concat_geo_whole"]
