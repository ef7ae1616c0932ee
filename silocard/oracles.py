"""SQL twins of the pipeline's steps, as named common table expressions that build on each other."""

from __future__ import annotations

from silocard.config import EncoderConfig
from silocard.functions.prng import below, sql_digest, sql_u32
from silocard.sources.fixtures import CORRUPT_SHARE, EDITS, roster_sql

ENC = EncoderConfig()
LEN = ENC.length


def _grams(col: str, tag: str | None = None, q: int = 2) -> str:
    lead = f"'{tag}:' || " if tag else ""
    return (
        f"CASE WHEN length({col}) >= {q} THEN list_distinct([{lead}substr({col}, i, {q}) for i in range(1, length({col}) - {q} + 2)]) "
        f"WHEN length({col}) > 0 THEN [{lead}{col}] ELSE [] END"
    )


def _tokens() -> str:
    parts = [_grams(a, a) for a in ENC.strings] + [f"CASE WHEN length({a}) > 0 THEN ['{a}:' || {a}] ELSE [] END" for a in ENC.categories]
    out = parts[0]
    for p in parts[1:]:
        out = f"list_concat({out}, {p})"
    return out


def quarter(hexed: str, i: str | int) -> str:
    start = i * 8 + 1 if isinstance(i, int) else f"({i}) * 8 + 1"
    return f"('0x' || substr({hexed}, {start}, 8))::BIGINT"


def positions(token: str) -> str:
    found = [f"({quarter(sql_digest(repr(ENC.seed), str(i // 4), token), i % 4)} % {LEN})::INT" for i in range(ENC.num_hashes)]
    return "[" + ", ".join(found) + "]"


def bloom(tokens: str) -> str:
    return f"list_sort(list_distinct(flatten(list_transform({tokens}, lambda t: {positions('t')}))))"


def flips(p: float, *keys: str) -> str:
    hexed = sql_digest(*keys, "(x // 4)::INT")
    return f"list_filter(range(0, {LEN}), lambda x: {quarter(hexed, 'x % 4')} < {below(p)})"


def xor(a: str, b: str) -> str:
    return f"list_sort(list_concat(list_filter({a}, lambda x: NOT list_contains({b}, x)), list_filter({b}, lambda x: NOT list_contains({a}, x))))"


def hamming(a: str, b: str) -> str:
    return f"(len({a}) + len({b}) - 2 * len(list_intersect({a}, {b})))"


def corrupted(source: str) -> str:
    h = sql_digest("'corrupt'", "record_id")
    edits = "[" + ", ".join(f"'{e}'" for e in EDITS) + "]"
    return f"""SELECT client_id, record_id, entity_id, CASE WHEN edit = 'exchange' THEN surname ELSE given END AS given,
      CASE edit WHEN 'substitute' THEN substr(surname, 1, a) || chr((97 + c % 26)::INT) || substr(surname, a + 2)
        WHEN 'delete' THEN substr(surname, 1, a) || substr(surname, a + 2)
        WHEN 'insert' THEN substr(surname, 1, a) || chr((97 + c % 26)::INT) || substr(surname, a + 1)
        WHEN 'swap' THEN substr(surname, 1, a) || substr(surname, a + 2, 1) || substr(surname, a + 1, 1) || substr(surname, a + 3)
        WHEN 'exchange' THEN given ELSE surname END AS surname,
      gender, CASE WHEN edit = 'blank' THEN '' ELSE postcode END AS postcode, suburb, edit
    FROM (SELECT *, CASE WHEN {quarter(h, 0)} < {below(CORRUPT_SHARE)} THEN {edits}[{quarter(h, 1)} % {len(EDITS)} + 1] END AS edit,
                 ({quarter(h, 2)} % greatest(length(surname) - 1, 1))::INT AS a, {quarter(h, 3)} AS c FROM {source})"""


#: name: (body, what it builds on)
CTES: dict[str, tuple[str, tuple[str, ...]]] = {
    "people": (roster_sql(), ()),
    "spoilt": (corrupted("people"), ("people",)),
    "tok": (f"SELECT client_id, record_id, entity_id, {_tokens()} AS tokens FROM people", ("people",)),
    "enc": (f"SELECT client_id, record_id, entity_id, {bloom('tokens')} AS positions FROM tok", ("tok",)),
    "spoilttok": (f"SELECT client_id, record_id, entity_id, {_tokens()} AS tokens FROM spoilt", ("spoilt",)),
    "spoiltenc": (f"SELECT client_id, record_id, entity_id, {bloom('tokens')} AS positions FROM spoilttok", ("spoilttok",)),
}


def with_ctes(select: str, *names: str, extra: dict[str, str] | None = None) -> str:
    """``select`` behind the named expressions and all they need, then ``extra`` ones."""
    order: list[str] = []

    def need(name: str) -> None:
        for other in CTES[name][1]:
            need(other)
        if name not in order:
            order.append(name)

    for name in names:
        need(name)
    parts = [f"{n} AS MATERIALIZED ({CTES[n][0]})" for n in order] + [f"{n} AS {'' if '(' in n else 'MATERIALIZED '}({b})" for n, b in (extra or {}).items()]
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + select if parts else select


def ldp(source: str, eps_p: float, seed: str = "ldp", key: str = "record_id") -> str:
    return f"SELECT * EXCLUDE (positions, flips), {xor('positions', 'flips')} AS positions FROM (SELECT *, {flips(eps_p, repr(seed), key)} AS flips FROM {source})"


def references(source: str, ratio: float = 0.1, seed: str = "ref") -> str:
    return f"""SELECT client_id, record_id AS ref_id, positions FROM (
      SELECT *, row_number() OVER (PARTITION BY client_id ORDER BY {sql_u32(repr(seed), "record_id")}, record_id) AS rank,
             count(*) OVER (PARTITION BY client_id) AS n FROM {source}) WHERE rank <= ceil(round(n * {ratio}, 9))"""


def dummies(source: str, p: float, low: int = 5, high: int = 10, seed: str = "dummy") -> str:
    many = f"({low} + {sql_u32(repr(seed), repr('n'), 'ref_id')} % {high - low + 1})"
    spread = f"SELECT *, unnest(range(1, {many}::INT + 1))::INT AS dummy_no FROM {source}"
    return f"""SELECT client_id, ref_id, dummy_no, {xor('positions', 'flips')} AS positions
      FROM (SELECT *, {flips(p, repr(seed), "ref_id", "dummy_no")} AS flips FROM ({spread}))"""


def centroids_of(source: str, k: int) -> str:
    """The filters of the ``k`` least records as centroids, in long form."""
    return f"SELECT cluster_id, unnest(positions) AS pos, 1.0::DOUBLE AS w FROM (SELECT (row_number() OVER (ORDER BY record_id) - 1)::INT AS cluster_id, positions FROM {source} ORDER BY record_id LIMIT {k})"


def assigned(points: str, cents: str, key: str = "client_id, record_id", k: int = 8) -> str:
    """Nearest centroid of each point; an absent position weighs nothing."""
    return f"""SELECT {key}, any_value(positions) AS positions, arg_min(cluster_id, (dist, cluster_id)) AS cluster_id, min(dist) AS dist FROM (
      SELECT p.*, c.cluster_id, round(len(p.positions) - 2 * coalesce(d.dot, 0) + c.n2, 9) AS dist
      FROM {points} p CROSS JOIN (SELECT cluster_id, sum(w * w) AS n2 FROM {cents} GROUP BY 1) c
      LEFT JOIN (SELECT {", ".join("q." + x.strip() for x in key.split(","))}, cluster_id, sum(w) AS dot FROM (SELECT {key}, unnest(positions) AS pos FROM {points}) q JOIN {cents} USING (pos) GROUP BY ALL) d
        ON {" AND ".join(f"d.{x.strip()} = p.{x.strip()}" for x in key.split(","))} AND d.cluster_id = c.cluster_id) GROUP BY ALL HAVING true"""


def assigned_min(points: str, cents: str, key: str = "client_id, record_id") -> str:
    inner = assigned(points, cents, key)
    return inner.replace(" GROUP BY ALL HAVING true", f" GROUP BY {key}")


def updated(asg: str, cents: str) -> str:
    """Cluster means; an empty cluster keeps its centroid."""
    return f"""SELECT cluster_id, pos, count(*)::DOUBLE / any_value(size) AS w FROM (SELECT cluster_id, unnest(positions) AS pos FROM {asg}) JOIN (SELECT cluster_id, count(*) AS size FROM {asg} GROUP BY 1) USING (cluster_id) GROUP BY 1, 2
      UNION ALL SELECT cluster_id, pos, w FROM {cents} WHERE cluster_id NOT IN (SELECT cluster_id FROM {asg})"""
