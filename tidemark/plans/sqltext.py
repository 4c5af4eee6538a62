"""DuckDB texts of the signals and stages, as common table expressions to be joined together."""

from __future__ import annotations

from tidemark.operators.score import PATTERNS, TEMPLATES
from tidemark.params import SegmentParams
from tidemark.sources import signals as s

_LINE = "l_shipdate, l_orderkey, l_linenumber, l_partkey"


def _smoothed(source: str) -> str:
    return f"SELECT entity_id, group_id, seq, round(avg(value) OVER (PARTITION BY entity_id ORDER BY seq ROWS BETWEEN {s.SMOOTH - 1} PRECEDING AND CURRENT ROW), {s.DIGITS}) AS value FROM ({source})"


_RAW = f"SELECT CAST(l_suppkey AS VARCHAR) AS entity_id, CAST(s_nationkey AS VARCHAR) AS group_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY {_LINE}) AS seq, l_extendedprice AS value FROM lineitem LEFT JOIN supplier ON l_suppkey = s_suppkey"
_LONG = " UNION ALL ".join(f"SELECT l_suppkey, {_LINE}, '{a}' AS axis, CAST({a} AS DOUBLE) AS value FROM lineitem" for a in s.AXES)
_AXES = f"SELECT concat_ws('|', CAST(l_suppkey AS VARCHAR), axis) AS entity_id, axis AS group_id, row_number() OVER (PARTITION BY l_suppkey, axis ORDER BY {_LINE}) AS seq, value FROM ({_LONG})"
_USER = f"SELECT CAST(user_id AS VARCHAR) AS entity_id, CAST(user_id % {s.GROUPS} AS VARCHAR) AS group_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS seq, value FROM events"
_P = s.PLAN
SIGNALS = {
    "user": _USER,
    "type": "SELECT event_type AS entity_id, event_type AS group_id, row_number() OVER (PARTITION BY event_type ORDER BY ts, event_id) AS seq, value FROM events",
    "raw": _RAW,
    "supplier": _smoothed(_RAW),
    "walk": f"SELECT entity_id, group_id, seq, round(sum(value - {s.CENTRE}) OVER (PARTITION BY entity_id ORDER BY seq ROWS UNBOUNDED PRECEDING), {s.DIGITS}) AS value FROM ({_RAW})",
    "axes": _smoothed(_AXES),
    "vector": "SELECT CAST(vec_id AS VARCHAR) AS entity_id, CAST(label AS VARCHAR) AS group_id, CAST(i AS BIGINT) AS seq, CAST(embedding[i] AS DOUBLE) AS value FROM (SELECT vec_id, label, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)",
    "words": "SELECT CAST(doc_id AS VARCHAR) AS entity_id, source AS group_id, CAST(i AS BIGINT) AS seq, CAST(length(w[i]) AS DOUBLE) AS value FROM (SELECT doc_id, source, w, unnest(range(1, len(w) + 1)) AS i FROM (SELECT doc_id, source, string_split(text, ' ') AS w FROM documents))",
    "planted": f"SELECT entity_id, group_id, seq, round(CASE WHEN seq >= {_P['change']} THEN {_P['factor']} ELSE 1.0 END * sin(6.283185307179586 * seq / {_P['period']}) + CASE WHEN seq = {_P['spike']} THEN {_P['height']} ELSE 0 END + value / {_P['noise']}, {s.DIGITS}) AS value FROM ({_USER})",
}


def sig(kind: str) -> str:
    return f"sig AS ({SIGNALS[kind]})"


def _frame(a: int, b: int) -> str:
    end = lambda x: "CURRENT ROW" if x == 0 else f"{-x} PRECEDING"
    return f"(PARTITION BY entity_id ORDER BY seq ROWS BETWEEN {end(a)} AND {end(b)})"


def stats(p: SegmentParams, quartiles: bool = True) -> str:
    """All window figures of each sample."""
    t = p.thirds
    frames = {"h": (-p.w + 1, 0), "h1": t[0], "h2": t[1], "h3": t[2], "h_recent": (t[2][0] - 1, -1)}
    heights = [f"max(value) OVER {_frame(*f)} - min(value) OVER {_frame(*f)} AS {n}" for n, f in frames.items()]
    iqrs = [f"round(quantile_cont(value, 0.75) OVER {_frame(*f)} - quantile_cont(value, 0.25) OVER {_frame(*f)}, 6) AS g{n[1:]}" for n, f in frames.items() if n != "h_recent"] if quartiles else []
    before = _frame(-p.w, -1)
    lag = [f"lag({x}, {p.alpha}) OVER (PARTITION BY entity_id ORDER BY seq) AS {x}_lag" for x in (["h", "g"] if quartiles else ["h"])]
    inner = f"SELECT *, min(value) OVER {before} AS lo, max(value) OVER {before} AS hi, {', '.join(heights + iqrs)} FROM sig"
    return f"stats AS (SELECT *, {', '.join(lag)} FROM ({inner})), judged AS (SELECT * FROM stats WHERE seq >= {p.reach})"


def tests(p: SegmentParams) -> dict[str, str]:
    intra = lambda k: f"(abs({k}3 - {k}1) > 0 AND abs({k}3 - {k}1) >= abs({k}2 - {k}1))"
    inter = lambda k: f"(abs({k}3 - {k}1) * {k}_lag > abs({k}_lag - {k}) * {k})"
    return {"perceived": f"(value > hi + {p.kappa} * h_recent OR value < lo - {p.kappa} * h_recent)", "intra": intra("h"), "inter": inter("h"), "quartile_intra": intra("g"), "quartile_inter": inter("g")}


def marks(p: SegmentParams) -> str:
    t = tests(p)
    used = [t["perceived"], *(t[c] for c in ("intra", "inter") if c in p.checkpoints), *((t["quartile_intra"], t["quartile_inter"]) if "quartile" in p.checkpoints else ())]
    return f"{stats(p)}, marks AS (SELECT entity_id, seq FROM judged WHERE {' AND '.join(used)})"


def segments() -> str:
    """Adaptive segments of every entity, from sig and marks."""
    return """last AS (SELECT entity_id, max(seq) AS last FROM sig GROUP BY 1),
starts AS (SELECT entity_id, seq AS start_seq FROM marks UNION SELECT entity_id, 1 FROM last),
segs AS (SELECT entity_id, seg_id, start_seq, end_seq, end_seq - start_seq + 1 AS n, 'adaptive' AS method FROM (
  SELECT entity_id, CAST(row_number() OVER (PARTITION BY entity_id ORDER BY start_seq) - 1 AS INTEGER) AS seg_id, start_seq, coalesce(lead(start_seq) OVER (PARTITION BY entity_id ORDER BY start_seq) - 1, last) AS end_seq
  FROM starts JOIN last USING (entity_id)))"""


def fixed(length: int, name: str = "fixed") -> str:
    return f"{name} AS (SELECT entity_id, CAST((seq - 1) // {length} AS INTEGER) AS seg_id, min(seq) AS start_seq, max(seq) AS end_seq, count(*) AS n, 'fixed' AS method FROM sig GROUP BY 1, 2)"


def hybrid(p: SegmentParams) -> str:
    return f"{segments()}, {fixed(p.fixed_length)}, hybrid AS (SELECT * FROM segs WHERE entity_id IN (SELECT entity_id FROM marks) UNION ALL SELECT * FROM fixed WHERE entity_id NOT IN (SELECT entity_id FROM marks))"


def seg(source: str = "segs") -> str:
    return f"seg AS (SELECT sig.entity_id, seg_id, seq, value FROM sig JOIN {source} AS z ON sig.entity_id = z.entity_id AND seq BETWEEN start_seq AND end_seq)"


_KEY = "PARTITION BY entity_id, seg_id"


def ratios() -> str:
    return f"""crest AS (SELECT *, coalesce(value > lag(value) OVER ({_KEY} ORDER BY seq) AND value > lead(value) OVER ({_KEY} ORDER BY seq), false) AS crest FROM seg),
numbered AS (SELECT *, count(*) FILTER (WHERE crest) OVER ({_KEY} ORDER BY seq ROWS UNBOUNDED PRECEDING) AS crest_no FROM crest),
dists AS (SELECT entity_id, seg_id, crest_no, max(value) FILTER (WHERE crest) - min(value) AS dist FROM numbered WHERE crest_no > 0 GROUP BY 1, 2, 3),
ratios AS (SELECT *, dist / nullif(lag(dist) OVER ({_KEY} ORDER BY crest_no), 0) AS ratio FROM dists)"""


def shapes() -> str:
    r = lambda c, d: f"round(coalesce({c}, {d}), 6) + 0.0"
    return f"""{ratios()},
rstat AS (SELECT entity_id, seg_id, avg(ratio) AS a, var_pop(ratio) AS v, min(ratio) AS lo, max(ratio) AS hi, quantile_cont(ratio, 0.75) - quantile_cont(ratio, 0.25) AS i, quantile_cont(ratio, 0.5) AS m FROM ratios WHERE ratio IS NOT NULL GROUP BY 1, 2),
centred AS (SELECT entity_id, seg_id, crest, seq - avg(seq) OVER ({_KEY}) AS dx, value - avg(value) OVER ({_KEY}) AS dy FROM crest),
pstat AS (SELECT entity_id, seg_id, count(*) AS n, count(*) FILTER (WHERE crest) AS peaks, sum(dx * dy) AS sxy, sqrt(sum(dx * dx)) * sqrt(sum(dy * dy)) AS scale FROM centred GROUP BY 1, 2),
shapes AS (SELECT entity_id, seg_id, {r("a", 1)} AS ct_mean, {r("v", 0)} AS ct_var, {r("lo", 1)} AS ct_min, {r("hi", 1)} AS ct_max, {r("i", 0)} AS ct_iqr, {r("m", 1)} AS ct_median,
  {r("peaks / n", 0)} AS peak_rate, {r("CASE WHEN scale > 1e-9 THEN sxy / scale ELSE 0 END", 0)} AS trend FROM pstat LEFT JOIN rstat USING (entity_id, seg_id))"""


def moments() -> str:
    high = lambda k: f"round(CASE WHEN sqrt(m2) > 1e-9 THEN c{k} / pow(sqrt(m2), {k}) ELSE 0 END, 4) + 0.0 AS m{k}"
    return f"""deviation AS (SELECT entity_id, seg_id, value, value - avg(value) OVER ({_KEY}) AS d FROM seg),
power AS (SELECT entity_id, seg_id, avg(value) AS m1, avg(d * d) AS m2, avg(pow(d, 3)) AS c3, avg(pow(d, 4)) AS c4, avg(pow(d, 5)) AS c5 FROM deviation GROUP BY 1, 2),
moments AS (SELECT entity_id, seg_id, round(m1, 6) + 0.0 AS m1, round(m2, 4) + 0.0 AS m2, {high(3)}, {high(4)}, {high(5)} FROM power)"""


def codes(source: str, columns: tuple[str, ...], name: str) -> str:
    cuts = [f"round(quantile_cont({c}, {q}), 6) AS {c}_{i}" for c in columns for i, q in ((1, 0.25), (2, 0.5), (3, 0.75))]
    def one(c: str) -> str:
        fence = f"1.5 * ({c}_3 - {c}_1)"
        return " + ".join(f"CASE WHEN {c} >= {x} THEN 1 ELSE 0 END" for x in (f"round({c}_1 - {fence}, 6)", f"{c}_1", f"{c}_2", f"{c}_3", f"round({c}_3 + {fence}, 6)"))
    coded = [f"CAST({one(c)} AS INTEGER) AS c{i + 1}" for i, c in enumerate(columns)]
    return f"{name}_cuts AS (SELECT {', '.join(cuts)} FROM {source}), {name} AS (SELECT entity_id, seg_id, {', '.join(coded)} FROM {source}, {name}_cuts)"


def nearest(source: str, anchors, width: int) -> str:
    """assigned: the nearest anchor of each row of codes, ties to the lower number."""
    d = [f"({' + '.join(f'(c{k + 1} - {v}) * (c{k + 1} - {v})' for k, v in enumerate(a[:width]))})" for a in anchors]
    least = f"least({', '.join(d)})"
    return f"assigned AS (SELECT entity_id, seg_id, CASE {' '.join(f'WHEN {x} = {least} THEN {i + 1}' for i, x in enumerate(d))} END AS anchor FROM {source})"


def fingerprints(q: int) -> str:
    return f"fps AS (SELECT entity_id, {', '.join(f'avg(CASE WHEN anchor = {j} THEN 1.0 ELSE 0.0 END) AS f{j}' for j in range(1, q + 1))}, count(*) AS n FROM assigned GROUP BY 1)"


def distance(q: int, lam: float = 1.0, f: str = "f", p: str = "p") -> str:
    miss = " + ".join(f"CASE WHEN ({f}{j} > 1e-9) <> ({p}{j} > 1e-9) THEN 1 ELSE 0 END" for j in range(1, q + 1))
    return f"sqrt({' + '.join(f'({f}{j} - {p}{j}) * ({f}{j} - {p}{j})' for j in range(1, q + 1))}) + {lam} * ({miss}) / {q}.0"


def seeds(q: int) -> str:
    return f"profiles0 AS (SELECT CAST(k AS INTEGER) AS class_id, {', '.join(f'CAST((k >> {q - j}) & 1 AS DOUBLE) AS p{j}' for j in range(1, q + 1))} FROM range(1, {2**q}) AS r(k))"


def grouped(q: int, rounds: int, lam: float = 1.0) -> str:
    """profiles0 .. profiles<rounds> and members0 .. members<rounds>."""
    out = [seeds(q)]
    for r in range(rounds + 1):
        out.append(f"members{r} AS (SELECT entity_id, {', '.join(f'f{j}' for j in range(1, q + 1))}, class_id, d FROM (SELECT *, row_number() OVER (PARTITION BY entity_id ORDER BY d, class_id) AS k FROM (SELECT *, round({distance(q, lam)}, 9) AS d FROM fps, profiles{r})) WHERE k = 1)")
        if r < rounds:
            cols = ", ".join(f"coalesce(avg(f{j}), any_value(p{j})) AS p{j}" for j in range(1, q + 1))
            out.append(f"profiles{r + 1} AS (SELECT class_id, {cols} FROM profiles{r} LEFT JOIN members{r} USING (class_id) GROUP BY class_id)")
    return ", ".join(out)


def scored(source: str) -> str:
    """scores: class_id and three scores of a profile table with p1..p4."""
    diffs = [f"p{i} - p{j} AS v{k}" for k, (i, j) in enumerate(((1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (3, 4)), 1)]
    test = {"+": "v{k} > 1e-12", "-": "v{k} < -1e-12", "0-": "v{k} <= 1e-12", "any": "true"}
    hit = {n: " + ".join(f"CASE WHEN {test[t].format(k=k)} THEN abs(v{k}) ELSE 0 END" for k, t in enumerate(signs, 1)) for n, signs in TEMPLATES.items()}
    total = " + ".join(f"abs(v{k})" for k in range(1, 7))
    return f"diffs AS (SELECT *, {', '.join(diffs)} FROM {source}), scores AS (SELECT class_id, {', '.join(f'round(CASE WHEN {total} > 1e-12 THEN ({hit[n]}) / ({total}) * 100 ELSE 0 END, 4) AS score_{n}' for n in PATTERNS)} FROM diffs)"


def balances() -> str:
    """profilesb and, to two digits, bscores: profiles of customers' balances by class, as score.balance_profiles() has them."""
    from tidemark.operators.score import BANDS

    band = " + ".join(("1", *(f"CASE WHEN c_acctbal >= {b} THEN 1 ELSE 0 END" for b in BANDS)))
    shares = ", ".join(f"avg(CASE WHEN b = {j} THEN 1.0 ELSE 0.0 END) AS p{j}" for j in range(1, 5))
    return f"profilesb AS (SELECT class_id, {shares} FROM (SELECT CAST(c_nationkey % 15 + 1 AS INTEGER) AS class_id, {band} AS b FROM customer WHERE c_nationkey IS NOT NULL AND c_acctbal IS NOT NULL) GROUP BY 1)"


def balance_scores() -> str:
    return f"{balances()}, {scored('profilesb')}, bscores AS (SELECT class_id, round(score_base, 2) AS score_base, round(score_range, 2) AS score_range, round(score_excur, 2) AS score_excur FROM scores)"
