"""SQL with the meaning of the Spark plans, for engines that have the given tables as views."""

from __future__ import annotations

from lexbridge.functions.text import COGNATE, CYRILLIC, FAR, LATIN
from lexbridge.operators.signals import SIGNALS
from lexbridge.sources.corpora import PAIRS

LETTERS = r"'\p{L}+'"
HASH = "CAST('0x' || substr(md5({0}), 1, 8) AS BIGINT)"


def words(text: str) -> str:
    return f"regexp_extract_all(lower({text}), {LETTERS})"


def form(word: str, line: str, name: str) -> str:
    pair = PAIRS[name]
    out = f"translate({word}, '{pair.letters[0]}', '{pair.letters[1]}')"
    if pair.script:
        out = f"translate(CASE WHEN {HASH.format(word)} % 4 = 0 THEN {word} ELSE {out} END, '{LATIN}', '{CYRILLIC}')"
    if pair.ambiguous:
        out = f"CASE WHEN {HASH.format(word)} % 8 = 0 AND {line} % 2 = 0 THEN {out} || 'x' ELSE {out} END"
    return out


def unnested(rows: str, columns: str, array: str, name: str, base: int = 0) -> str:
    """Rows of a list with their numbers, from ``base``."""
    shift = "" if base == 1 else " - 1"
    return f"SELECT {columns}, unnest({array}) AS {name}, generate_subscripts({array}, 1){shift} AS pos FROM {rows}"


def base(pairs: tuple[str, ...], rho: str = "6") -> str:
    """CTEs: lines, src and eng (pair_id, doc_id, corpus, line_no, ws), dict, days, vocab_f, vocab_e, words, targets, seed."""
    sides = " UNION ALL ".join(
        f"SELECT '{p}' AS pair_id, doc_id, corpus, line_no, list_transform(ws, lambda w: {form('w', 'line_no', p)}) AS ws FROM lines WHERE substr(md5('s' || doc_id || '-' || line_no), 1, 1) < '{rho}'"
        + (" AND substr(md5('q' || doc_id || '-' || line_no), 1, 1) < '4'" if PAIRS[p].small else "")
        for p in pairs
    )
    names = ", ".join(f"('{p}')" for p in pairs)
    truth = " UNION ".join(f"SELECT pair_id, {form('e', n, p)} AS f, e FROM (SELECT DISTINCT pair_id, unnest(ws) AS e FROM eng) WHERE pair_id = '{p}'" for p in pairs for n in ("1", "0"))
    return f"""
docs AS (SELECT doc_id, text, source FROM documents WHERE lang = 'en' AND doc_id IN (SELECT min(doc_id) FROM documents WHERE lang = 'en' AND text IS NOT NULL GROUP BY text)),
cut AS (SELECT doc_id, CASE WHEN CAST(substr(source, 4) AS INT) % 2 = 1 THEN 'ency' ELSE 'crawl' END AS corpus, string_split(text, chr(10)) AS ls FROM docs),
lines AS (SELECT doc_id, corpus, pos AS line_no, {words('line')} AS ws FROM ({unnested('cut', 'doc_id, corpus', 'ls', 'line')}) WHERE len({words('line')}) > 0),
src AS ({sides}),
eng AS (SELECT pair_id, doc_id, corpus, line_no, ws FROM lines, (VALUES {names}) AS p(pair_id) WHERE substr(md5('t' || doc_id || '-' || line_no), 1, 1) < '{rho}'),
dict AS ({truth}),
days AS (SELECT d.doc_id, CAST(v.ts AS DATE) AS day FROM documents d JOIN events v ON v.event_id = (d.doc_id * 7919) % (SELECT count(*) FROM events)),
vocab_f AS (SELECT pair_id, word, n, n / sum(n) OVER (PARTITION BY pair_id) AS rel FROM (SELECT pair_id, word, count(*) AS n FROM (SELECT pair_id, unnest(ws) AS word FROM src) GROUP BY ALL)),
vocab_e AS (SELECT pair_id, word, n, n / sum(n) OVER (PARTITION BY pair_id) AS rel FROM (SELECT pair_id, word, count(*) AS n FROM (SELECT pair_id, unnest(ws) AS word FROM eng) GROUP BY ALL)),
capped AS (SELECT pair_id, word AS f, n, rel FROM vocab_f WHERE n >= 3 AND (pair_id, word) IN (SELECT pair_id, f FROM dict)
  QUALIFY row_number() OVER (PARTITION BY pair_id ORDER BY md5('v1' || word), word) <= 8000),
words AS (SELECT *, CASE ntile(3) OVER (PARTITION BY pair_id ORDER BY md5('v1' || f), f) WHEN 1 THEN 'train' WHEN 2 THEN 'dev' ELSE 'test' END AS part FROM capped),
targets AS (SELECT pair_id, word AS e, n, rel FROM vocab_e WHERE n >= 5),
seed AS (SELECT pair_id, f, e, 1.0::DOUBLE / count(*) OVER (PARTITION BY pair_id, f) AS share FROM dict JOIN words USING (pair_id, f) WHERE part = 'train')"""


def _unit(name: str) -> str:
    return f"SELECT *, c / sqrt(sum(c * c) OVER (PARTITION BY pair_id, word)) AS unit FROM {name}"


def _neighbours(side: str, corpus: str, keep: str) -> str:
    offsets = ", ".join(f"CASE WHEN pos + {d} BETWEEN 0 AND len(ws) - 1 THEN ws[pos + {d} + 1] END" for d in (-2, -1, 1, 2))
    spread = f"SELECT pair_id, word, unnest([{offsets}]) AS key FROM ({unnested(f'(SELECT * FROM {side} WHERE corpus = {corpus!r})', 'pair_id, ws', 'ws', 'word')}) WHERE (pair_id, word) IN (SELECT pair_id, word FROM {keep})"
    return f"SELECT pair_id, word, key, CAST(count(*) AS DOUBLE) AS c FROM ({spread}) WHERE key IS NOT NULL GROUP BY ALL"


def signatures(part: str | None, grain: str = "day") -> str:
    """CTEs keep_f, keep_e and sig_f_*, sig_e_* for topic, time and the two contexts."""
    key = "CAST(day AS VARCHAR)" if grain == "day" else f"CAST(CAST(date_trunc('{grain}', day) AS DATE) AS VARCHAR)"
    out = [
        "keep_f AS (SELECT pair_id, f AS word FROM words" + (f" WHERE part = '{part}')" if part else ")"),
        "keep_e AS (SELECT pair_id, e AS word FROM targets)",
        "linked AS (SELECT DISTINCT pair_id, doc_id FROM src WHERE corpus = 'ency' INTERSECT SELECT DISTINCT pair_id, doc_id FROM eng WHERE corpus = 'ency')",
        "seed_keys AS (SELECT DISTINCT pair_id, e AS key FROM seed)",
    ]
    for s, side in (("f", "src"), ("e", "eng")):
        flat = f"SELECT pair_id, doc_id, unnest(ws) AS word FROM {side} WHERE corpus = '{{0}}'"
        kept = f"(pair_id, word) IN (SELECT pair_id, word FROM keep_{s})"
        out += [
            f"topic_{s} AS (SELECT pair_id, word, CAST(doc_id AS VARCHAR) AS key, CAST(count(*) AS DOUBLE) AS c FROM ({flat.format('ency')}) WHERE {kept} AND (pair_id, doc_id) IN (SELECT pair_id, doc_id FROM linked) GROUP BY ALL)",
            f"time_{s} AS (SELECT pair_id, word, {key} AS key, CAST(count(*) AS DOUBLE) AS c FROM ({flat.format('crawl')}) JOIN days USING (doc_id) WHERE {kept} GROUP BY ALL)",
        ]
        for corpus in ("crawl", "ency"):
            raw = _neighbours(side, corpus, f"keep_{s}")
            out.append(
                f"{corpus}_f AS (SELECT r.pair_id, r.word, d.e AS key, sum(r.c * d.share) AS c FROM ({raw}) r JOIN seed d ON r.pair_id = d.pair_id AND r.key = d.f GROUP BY ALL)"
                if s == "f"
                else f"{corpus}_e AS (SELECT * FROM ({raw}) WHERE (pair_id, key) IN (SELECT pair_id, key FROM seed_keys))"
            )
        out += [f"u_{n}_{s} AS ({_unit(f'{n}_{s}')})" for n in ("topic", "time", "crawl", "ency")]
    return ",\n".join(out)


_SIG = {"ency_topic": "topic", "crawl_time": "time", "crawl_context": "crawl", "ency_context": "ency"}


def scores(part: str | None, names: tuple[str, ...] = tuple(SIGNALS)) -> str:
    """CTEs s_<signal> (pair_id, f, e, score)."""
    out = []
    for n in names:
        if n in _SIG:
            body = f"SELECT pair_id, f, e, round(x, 6) AS score FROM (SELECT a.pair_id, a.word AS f, b.word AS e, sum(a.unit * b.unit) AS x FROM u_{_SIG[n]}_f a JOIN u_{_SIG[n]}_e b ON a.pair_id = b.pair_id AND a.key = b.key GROUP BY ALL) WHERE round(x, 6) > 0"
        else:
            value = edit("w.f", "t.e") if n == "edit" else "round(abs(ln(w.rel) - ln(t.rel)), 6)"
            body = f"SELECT w.pair_id, w.f, t.e, {value} AS score FROM words w JOIN targets t ON w.pair_id = t.pair_id" + (f" WHERE w.part = '{part}'" if part else "")
        out.append(f"s_{n} AS ({body})")
    return ",\n".join(out)


def roman(word: str) -> str:
    return f"translate({word}, '{CYRILLIC}', '{LATIN}')"


def edit(f: str, e: str) -> str:
    """DuckDB counts edits in bytes, so letters outside ASCII are folded to single ones first."""
    one = lambda x: f"translate({x}, 'éèêëàâäáíìîïóòôöúùûüñçßæœøåÿ', '0123456789#$%&*+-./:;<=>?@[')"
    a, b = one(roman(f)), one(e)
    return f"round(levenshtein({a}, {b}) / ((length({f}) + length({e})) / 2.0::DOUBLE), 6)"


def lists(names: tuple[str, ...] = tuple(SIGNALS), n: int = 1000) -> str:
    """CTE lists (pair_id, f, e, signal, score, rank)."""
    one = "SELECT pair_id, f, e, '{0}' AS signal, score, rank() OVER (PARTITION BY pair_id, f ORDER BY score {1}) AS rank FROM s_{0} QUALIFY rank <= {2}"
    return "lists AS (" + " UNION ALL ".join(one.format(s, "DESC" if SIGNALS[s] > 0 else "ASC", n) for s in names) + ")"


def fusion(n_signals: int) -> str:
    return f"""fused AS (SELECT pair_id, f, e, round(sum(1.0::DOUBLE / rank) / {n_signals}, 6) AS score FROM lists GROUP BY ALL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY pair_id, f ORDER BY score DESC, e) AS position FROM fused)"""


def features() -> str:
    """CTE feats: the 13 features and the label of every listed pair."""
    cols = []
    for s in SIGNALS:
        if s not in ("edit", "freq"):
            cols.append(f"coalesce(max(score) FILTER (signal = '{s}'), 0.0::DOUBLE) AS {s}")
        cols.append(f"coalesce(max(1.0::DOUBLE / rank) FILTER (signal = '{s}'), 0.0::DOUBLE) AS rr_{s}")
    return f"""wide AS (SELECT pair_id, f, e, {', '.join(cols)} FROM lists GROUP BY ALL),
feats AS (SELECT x.*, {edit('x.f', 'x.e')} AS edit, round(abs(ln(w.rel) - ln(t.rel)), 6) AS freq, CASE WHEN x.f = x.e THEN 1 ELSE 0 END AS same_string,
  CASE WHEN d.f IS NULL THEN 0 ELSE 1 END AS label
  FROM wide x JOIN words w ON x.pair_id = w.pair_id AND x.f = w.f JOIN targets t ON x.pair_id = t.pair_id AND x.e = t.e
  LEFT JOIN dict d ON x.pair_id = d.pair_id AND x.f = d.f AND x.e = d.e)"""


def accuracy(ranked: str = "ranked", part: str = "test") -> str:
    return f"""best AS (SELECT pair_id, f, min(position) AS best FROM {ranked} WHERE (pair_id, f, e) IN (SELECT pair_id, f, e FROM dict) GROUP BY ALL),
judged AS (SELECT w.pair_id, w.f, b.best FROM words w LEFT JOIN best b ON w.pair_id = b.pair_id AND w.f = b.f WHERE w.part = '{part}')"""


def bitext(pairs: tuple[str, ...]) -> str:
    """CTE bitext (pair_id, sent_id, digit, part, f, e)."""
    sides = " UNION ALL ".join(f"SELECT '{p}' AS pair_id, sent_id, digit, part, list_transform(k2, lambda w: {form('w', '1', p)}) AS f, e FROM swapped" for p in pairs)
    return f"""
bdocs AS (SELECT doc_id, regexp_split_to_array(text, '[.!?\\n]') AS ls FROM documents WHERE lang = 'en' AND doc_id IN (SELECT min(doc_id) FROM documents WHERE lang = 'en' AND text IS NOT NULL GROUP BY text)),
sents AS (SELECT doc_id, pos AS no, {words('sent')} AS e FROM ({unnested('bdocs', 'doc_id', 'ls', 'sent')})),
based AS (SELECT CAST(doc_id AS VARCHAR) || '-' || CAST(no AS VARCHAR) AS sent_id, substr(md5('split' || doc_id), 1, 1) AS digit, e, list_filter(e, lambda w: w <> 'a') AS k FROM sents WHERE len(e) BETWEEN 1 AND 40),
swapped AS (SELECT sent_id, digit, CASE WHEN digit <= '2' THEN 'train' WHEN digit = 'e' THEN 'dev' WHEN digit = 'f' THEN 'devtest' END AS part, e,
  CASE WHEN {HASH.format('sent_id')} % 2 = 0 THEN list_transform(range(len(k)), lambda i: k[CASE WHEN i % 2 = 0 AND i + 1 < len(k) THEN i + 2 WHEN i % 2 = 1 THEN i ELSE i + 1 END]) ELSE k END AS k2
  FROM based WHERE len(k) > 0),
bitext AS ({sides})"""
