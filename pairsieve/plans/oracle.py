"""Each query's result in plain SQL on the given tables, for an engine other than Spark.

The views are rebuilt from the tables by common table expressions; a query names those that it needs and the rest
follow. Thresholds are integers and doubles are rounded to six places, as in the queries.
"""

from __future__ import annotations

TOP = 800

#: name -> (needed expressions, SQL)
VIEWS: dict[str, tuple[list[str], str]] = {}


def view(name: str, needs: str, sql: str) -> None:
    VIEWS[name] = (needs.split(), sql)


def assembled(sql: str, needs: str) -> str:
    """The SELECT behind all expressions that it needs, each after those that it needs itself."""
    order: list[str] = []

    def add(name):
        if name not in order:
            for n in VIEWS[name][0]:
                add(n)
            order.append(name)

    for n in needs.split():
        add(n)
    if not order:
        return sql
    return "WITH RECURSIVE " + ",\n".join(f"{n} AS ({VIEWS[n][1]})" for n in order) + "\n" + sql


def hex_mod(value: str, start: int, digits: int, k: int | None = None) -> str:
    number = f"CAST('0x' || substr(md5({value}), {start}, {digits}) AS BIGINT)"
    return number if k is None else f"({number} % {k})"


def count(text: str) -> str:
    return f"len(regexp_extract_all(coalesce({text}, ''), '\\S+'))"


def squeezed(text: str) -> str:
    return f"trim(regexp_replace({text}, '\\s+', ' ', 'g'))"


def parted(text: str) -> str:
    return squeezed(f"regexp_replace({text}, '([^\\p{{L}}\\p{{N}}\\s_])', ' \\1 ', 'g')")


view("pieces", "", r"""
SELECT doc_id, lang, unnest(l) AS piece, generate_subscripts(l, 1) AS sn
FROM (SELECT doc_id, lang, string_split(regexp_replace(text, '([.!?])[ \t]+', '\1' || chr(10), 'g'), chr(10)) AS l FROM documents)""")
view("sentences", "pieces", f"""
SELECT *, {count('text')} AS n FROM (SELECT doc_id, sn, lang, {parted("replace(piece, '#', '_')")} AS text FROM pieces) WHERE text <> ''""")
view("lettered", "sentences", r"""
SELECT *, len(list_filter(string_split(text, ' '), lambda w: regexp_matches(w, '^\p{L}+$'))) AS a FROM sentences""")
view("base", "lettered", """
SELECT lang, text, n, row_number() OVER (PARTITION BY lang ORDER BY ord) AS pair_id FROM (
  SELECT lang, text, any_value(n) AS n, min(doc_id * 100000 + sn) AS ord FROM lettered
  WHERE a >= 5 AND n <= 45 AND 10 * a >= 7 * n GROUP BY lang, text)""")
view("vocab", "sentences", rf"""
SELECT lang, word, rank FROM (
  SELECT lang, word, row_number() OVER (PARTITION BY lang ORDER BY c DESC, word) - 1 AS rank FROM (
    SELECT lang, lower(w) AS word, count(*) AS c FROM (SELECT lang, unnest(string_split(text, ' ')) AS w FROM sentences)
    WHERE regexp_matches(w, '^\p{{L}}+$') AND length(w) >= 2 GROUP BY lang, lower(w))) WHERE rank < {TOP}""")
view("words", "base vocab", rf"""
SELECT b.pair_id, b.n, b.k, b.w, CASE WHEN b.low IS NOT NULL THEN coalesce(v.rank, {hex_mod('b.low', 1, 7, TOP)}) END AS rank FROM (
  SELECT *, CASE WHEN regexp_matches(w, '^\p{{L}}+$') THEN lower(w) END AS low FROM (
    SELECT pair_id, n, unnest(string_split(text, ' ')) AS w, generate_subscripts(string_split(text, ' '), 1) AS k FROM base WHERE lang = 'de')) b
LEFT JOIN (SELECT * FROM vocab WHERE lang = 'de') v ON v.word = b.low""")
view("translated", "words vocab", f"""
SELECT pair_id, n, string_agg(coalesce(s.word, w), ' ' ORDER BY k) AS src, string_agg(coalesce(t.word, w), ' ' ORDER BY k) AS tgt,
  {hex_mod('pair_id::VARCHAR', 1, 7, 100)} AS h
FROM words LEFT JOIN (SELECT * FROM vocab WHERE lang = 'de') s ON s.rank = words.rank
LEFT JOIN (SELECT * FROM vocab WHERE lang = 'en') t ON t.rank = words.rank AND s.rank IS NOT NULL GROUP BY pair_id, n""")
view("classed", "translated", """
SELECT *, CASE WHEN h < 30 THEN 'clean' WHEN h < 42 THEN 'misaligned' WHEN h < 50 THEN 'copy' WHEN h < 56 THEN 'near_copy'
  WHEN h < 62 THEN 'wrong_lang' WHEN h < 68 THEN 'short' WHEN h < 72 THEN 'long' WHEN h < 75 THEN 'url' WHEN h < 78 THEN 'spelled'
  WHEN h < 85 THEN 'numeric' WHEN h < 91 THEN 'exact_dup' WHEN h < 96 THEN 'near_dup' ELSE 'ratio' END AS cls,
  lead(tgt) OVER (PARTITION BY n ORDER BY pair_id) AS next_tgt FROM translated""")
view("cleans", "classed", "SELECT src AS c_src, tgt AS c_tgt, row_number() OVER (ORDER BY pair_id) - 1 AS k FROM classed WHERE cls = 'clean'")
view("planted", "classed cleans base", r"""
SELECT p.pair_id,
  CASE cls WHEN 'wrong_lang' THEN coalesce(f.text, src) WHEN 'short' THEN array_to_string(string_split(src, ' ')[1:2], ' ')
    WHEN 'long' THEN repeat(src || ' ', 9) || src WHEN 'url' THEN 'http www example' || repeat('abcdef', 20)
    WHEN 'spelled' THEN 'a b c d e f g h i j' WHEN 'numeric' THEN src || repeat(' 7', len(string_split(src, ' ')))
    WHEN 'exact_dup' THEN c_src WHEN 'near_dup' THEN regexp_replace(c_src, '^\S+', 'neu') ELSE src END AS src,
  CASE cls WHEN 'misaligned' THEN coalesce(next_tgt, tgt) WHEN 'copy' THEN src WHEN 'near_copy' THEN regexp_replace(src, '\S+$', 'xx')
    WHEN 'short' THEN array_to_string(string_split(tgt, ' ')[1:2], ' ') WHEN 'long' THEN repeat(tgt || ' ', 9) || tgt
    WHEN 'url' THEN 'http www example' || repeat('abcdef', 20) WHEN 'spelled' THEN 'a b c d e f g h i j'
    WHEN 'numeric' THEN tgt || repeat(' 7', len(string_split(tgt, ' '))) WHEN 'exact_dup' THEN c_tgt
    WHEN 'near_dup' THEN regexp_replace(c_tgt, '^\S+', 'new') WHEN 'ratio' THEN array_to_string(string_split(tgt, ' ')[1:3], ' ') ELSE tgt END AS tgt,
  cls
FROM classed p LEFT JOIN (SELECT * FROM base WHERE lang = 'fr') f ON f.pair_id = p.pair_id
LEFT JOIN cleans c ON c.k = (7 * p.pair_id) % greatest((SELECT count(*) FROM cleans), 1)""")
view("zipped", "sentences", """
SELECT d.r AS pair_id, d.text AS src, e.text AS tgt, 'zip' AS cls
FROM (SELECT text, row_number() OVER (ORDER BY doc_id, sn) AS r FROM sentences WHERE lang = 'de') d
JOIN (SELECT text, row_number() OVER (ORDER BY doc_id, sn) AS r FROM sentences WHERE lang = 'en') e USING (r)""")
view("turns", "", f"""
SELECT a.conv_id * 1000 + b.turn AS pair_id, {parted("replace(coalesce(a.text, ''), '#', '_')")} AS src,
  {parted("replace(coalesce(b.text, ''), '#', '_')")} AS tgt, 'turn' AS cls
FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1 WHERE a.role = 'user' AND b.role = 'assistant'""")
view("split", "planted", f"SELECT *, {hex_mod('pair_id::VARCHAR', 8, 2)} AS part FROM planted")
view("curated", "split", "SELECT pair_id, src, tgt FROM split WHERE part >= 26 AND part < 128 AND cls = 'clean'")
view("noisy", "split", "SELECT pair_id, src, tgt, cls FROM split WHERE part >= 128")
view("heldout", "split", "SELECT pair_id, src, tgt FROM split WHERE part < 26 AND cls = 'clean'")


def letters(side: str, kind: str) -> str:
    return count(f"regexp_replace({side}, '[^\\s{kind}]+', '', 'g')")


def coded(side: str) -> str:
    return f"array_to_string(list_transform(string_split(lower({side}), ' '), lambda w: chr(32 + list_position(ws, w)::INTEGER)), '')"


def statistics(pairs: str) -> str:
    """Counts of both sides and the word edit distance d, through one ASCII character per distinct word."""
    return f"""
SELECT *, levenshtein({coded('src')}, {coded('tgt')}) AS d FROM (
  SELECT *, {count('src')} AS n_src, {count('tgt')} AS n_tgt, length(replace(src, ' ', '')) AS c_src, length(replace(tgt, ' ', '')) AS c_tgt,
    {letters('src', r'\p{L}')} AS w_src, {letters('tgt', r'\p{L}')} AS w_tgt, {letters('src', 'A-Za-z')} AS a_src, {letters('tgt', 'A-Za-z')} AS a_tgt,
    list_distinct(list_concat(string_split(lower(src), ' '), string_split(lower(tgt), ' '))) AS ws FROM {pairs})"""


def plain_statistics(pairs: str) -> str:
    """The same where R4 comes first: the distance is needed only for short sides."""
    return f"""
SELECT *, CASE WHEN n_src <= 50 AND n_tgt <= 50 AND len(ws) <= 90 THEN levenshtein({coded('src')}, {coded('tgt')}) END AS d FROM (
  SELECT *, {count('src')} AS n_src, {count('tgt')} AS n_tgt, length(replace(src, ' ', '')) AS c_src, length(replace(tgt, ' ', '')) AS c_tgt,
    {letters('src', r'\p{L}')} AS w_src, {letters('tgt', r'\p{L}')} AS w_tgt, {letters('src', 'A-Za-z')} AS a_src, {letters('tgt', 'A-Za-z')} AS a_tgt,
    list_distinct(list_concat(string_split(lower(src), ' '), string_split(lower(tgt), ' '))) AS ws FROM {pairs})"""


view("stats", "planted", statistics("planted"))
KEEP = {
    "R1": "w_src >= 3 AND w_tgt >= 3",
    "R2": "c_src BETWEEN 2 * n_src AND 20 * n_src AND c_tgt BETWEEN 2 * n_tgt AND 20 * n_tgt",
    "R3": "10 * greatest(n_src + 1, n_tgt + 1) <= 17 * least(n_src + 1, n_tgt + 1)",
    "R4": "n_src <= 50 AND n_tgt <= 50",
    "R6": "NOT (d <= 1 OR 20 * d <= 3 * (n_src + n_tgt))",
    "R7": "10 * a_src >= 6 * n_src AND 10 * a_tgt >= 6 * n_tgt",
}


def verdict(until: str = "R7") -> str:
    return "CASE " + " ".join(f"WHEN NOT ({c}) THEN '{r}'" for r, c in KEEP.items() if r <= until) + " END"


view("judged", "stats", f"SELECT *, {verdict()} AS rejected_by FROM stats")
view("alive", "judged", "SELECT pair_id, src, tgt FROM judged WHERE rejected_by IS NULL")


def greedy(name: str, needs: str, vertices: str, variant: str = "leave_one_out") -> None:
    """Views <name>_g, _e, _s: signatures of (v, text), edges to earlier vertices, and the settled states."""
    left_out = (
        "list_transform(range(1, len(t) + 1), lambda i: array_to_string(list_concat(t[1:i - 1], t[i + 1:]), ' '))"
    )
    sigs = {"leave_one_out": left_out, "with_full": f"list_concat({left_out}, [text])", "exact": "[text]"}[variant]
    view(f"{name}_g", needs, f"""
SELECT DISTINCT v, side, unnest({sigs}) AS s FROM (SELECT v, side, text, string_split(text, ' ') AS t FROM ({vertices}) WHERE text <> '')""")
    view(f"{name}_e", f"{name}_g", f"SELECT DISTINCT x.v AS a, y.v AS b FROM {name}_g x JOIN {name}_g y ON x.s = y.s AND x.side = y.side AND x.v < y.v")
    view(f"{name}_s", f"{name}_e {name}_g", f"""
SELECT DISTINCT v, 'u' AS st, 0 AS it FROM {name}_g
UNION ALL
SELECT s.v, CASE WHEN s.st <> 'u' THEN s.st WHEN coalesce(g.k, FALSE) THEN 'd' WHEN NOT coalesce(g.u, FALSE) THEN 'k' ELSE 'u' END, s.it + 1
FROM {name}_s s LEFT JOIN (SELECT e.b AS v, bool_or(p.st = 'k') AS k, bool_or(p.st = 'u') AS u FROM {name}_e e JOIN {name}_s p ON p.v = e.a GROUP BY e.b) g ON g.v = s.v
WHERE EXISTS (SELECT 1 FROM {name}_s q WHERE q.st = 'u')""")
    view(f"{name}_lost", f"{name}_s", f"SELECT DISTINCT v FROM {name}_s WHERE it = (SELECT max(it) FROM {name}_s) AND st = 'd'")


def both_sides(pairs: str, shared: bool = True, low: bool = False) -> str:
    text = (lambda c: f"lower({c})") if low else (lambda c: c)
    return f"""SELECT 2 * pair_id AS v, 0 AS side, {text('src')} AS text FROM {pairs} UNION ALL
SELECT 2 * pair_id + 1, {0 if shared else 1}, {text('tgt')} FROM {pairs}"""


greedy("loo", "alive", both_sides("alive"))
greedy("full", "alive", both_sides("alive"), "with_full")
greedy("apart", "alive", both_sides("alive", shared=False))
greedy("lowered", "alive", both_sides("alive", low=True))
view("own_g", "alive", """
SELECT v, count(DISTINCT side) AS sides, s FROM (SELECT pair_id AS v, side, unnest(list_transform(range(1, len(t) + 1),
  lambda i: array_to_string(list_concat(t[1:i - 1], t[i + 1:]), ' '))) AS s FROM (
  SELECT pair_id, 0 AS side, string_split(src, ' ') AS t FROM alive UNION ALL SELECT pair_id, 1, string_split(tgt, ' ') FROM alive)) GROUP BY v, s""")
view("own", "own_g", "SELECT DISTINCT v FROM own_g WHERE sides = 2")
view("pairs_apart", "alive own", """SELECT pair_id, src, tgt FROM alive WHERE pair_id NOT IN (SELECT v FROM own)""")
greedy("unit", "pairs_apart", "SELECT pair_id AS v, 0 AS side, src AS text FROM pairs_apart UNION ALL SELECT pair_id, 0, tgt FROM pairs_apart")


def redundant(lost: str) -> str:
    return f"SELECT pair_id, pair_id IN (SELECT v // 2 FROM {lost}) AS redundant FROM alive"


def funnel(judged: str, lost: str) -> str:
    steps = ["R1", "R2", "R3", "R4", "R6", "R7", "R8"]
    place = "CASE " + " ".join(f"WHEN r = '{s}' THEN {k}" for k, s in enumerate(steps, 1)) + f" ELSE {len(steps) + 1} END"
    names = ", ".join(f"({k}, '{s}')" for k, s in enumerate(["all", *steps]))
    return f"""
, f AS (SELECT {place} AS gone, n_src, n_tgt FROM (
  SELECT *, coalesce(rejected_by, CASE WHEN pair_id IN (SELECT v // 2 FROM {lost}) THEN 'R8' END) AS r FROM {judged})),
s AS (SELECT * FROM (VALUES {names}) AS t(step, name)),
j AS (SELECT step, name, count(*) FILTER (gone > step) AS pairs, coalesce(sum(n_src) FILTER (gone > step), 0)::BIGINT AS src_tokens,
  coalesce(sum(n_tgt) FILTER (gone > step), 0)::BIGINT AS tgt_tokens, count(*) FILTER (gone = step) AS removed FROM s LEFT JOIN f ON TRUE GROUP BY step, name)
SELECT step, name, pairs, src_tokens, tgt_tokens, removed,
  round(CASE WHEN pairs + removed > 0 THEN 100.0::DOUBLE * removed / (pairs + removed) ELSE 0 END, 6) AS removed_pct FROM j"""


for _name in ("zipped", "turns"):
    view(f"{_name}_stats", _name, plain_statistics(_name))
    view(f"{_name}_judged", f"{_name}_stats", f"SELECT *, {verdict()} AS rejected_by FROM {_name}_stats")
    view(f"{_name}_alive", f"{_name}_judged", f"SELECT pair_id, src, tgt FROM {_name}_judged WHERE rejected_by IS NULL")
    greedy(f"{_name}_loo", f"{_name}_alive", both_sides(f"{_name}_alive"))

greedy("parts", "", "SELECT p_partkey AS v, 0 AS side, lower(p_name) AS text FROM part")

greedy("turns_loo", "turns", both_sides("turns"))
view("page_pieces", "", f"""
SELECT page_id, unnest(l) AS piece, generate_subscripts(l, 1) AS sn FROM (
  SELECT page_id, string_split(regexp_replace(t, '([.!?])[ \\t]+', '\\1' || chr(10), 'g'), chr(10)) AS l FROM (
    SELECT page_id, @UNESCAPED@ AS t FROM pages))""")
view("page_sentences", "page_pieces", f"""
SELECT page_id * 100000 + sn AS v, text FROM (SELECT page_id, sn, {parted("replace(piece, '#', '_')")} AS text FROM page_pieces)
WHERE {count('text')} >= 3""")
greedy("pages_loo", "page_sentences", "SELECT v, 0 AS side, text FROM page_sentences")

# Lexicon: five iterations over co-occurrence rows with multiplicities.


def lexicon(name: str, needs: str, pairs: str, src: str, tgt: str, iters: int = 5) -> None:
    view(f"{name}_c", needs, f"""
SELECT a.pair_id, f, e, nf, ne FROM (
  SELECT pair_id, f, count(*) AS nf FROM (SELECT pair_id, unnest(list_concat([''], string_split({src}, ' '))) AS f FROM {pairs}) GROUP BY ALL) a
JOIN (SELECT pair_id, e, count(*) AS ne FROM (SELECT pair_id, unnest(string_split({tgt}, ' ')) AS e FROM {pairs}) GROUP BY ALL) b USING (pair_id)""")
    view(f"{name}_0", f"{name}_c", f"SELECT DISTINCT f, e, 1.0::DOUBLE AS t FROM {name}_c")
    for k in range(1, iters + 1):
        view(f"{name}_{k}", f"{name}_c {name}_{k - 1}", f"""
SELECT f, e, c / sum(c) OVER (PARTITION BY f) AS t FROM (
  SELECT f, e, sum(nf * ne * t / z) AS c FROM (
    SELECT c.f, c.e, nf, ne, t, sum(nf * t) OVER (PARTITION BY pair_id, c.e) AS z FROM {name}_c c JOIN {name}_{k - 1} p ON p.f = c.f AND p.e = c.e) GROUP BY f, e)""")
    view(f"{name}_t", f"{name}_{iters}", f"SELECT * FROM {name}_{iters} WHERE t >= 1e-6")


def lexicon_scores(name: str, table: str, pairs: str, src: str, tgt: str, needs: str) -> None:
    view(name, f"{table} {needs}", f"""
SELECT pair_id, sum(ne * ln(greatest(z, 1e-7))) - sum(ne) * ln(any_value(j) + 1) AS lp FROM (
  SELECT pair_id, r.e, any_value(ne) AS ne, sum(nf * coalesce(t, 0)) AS z, any_value(j) AS j FROM (
    SELECT a.pair_id, a.f, b.e, nf, ne, j FROM (
      SELECT pair_id, f, count(*) AS nf FROM (SELECT pair_id, unnest(list_concat([''], string_split({src}, ' '))) AS f FROM {pairs}) GROUP BY ALL) a
    JOIN (SELECT pair_id, e, count(*) AS ne FROM (SELECT pair_id, unnest(string_split({tgt}, ' ')) AS e FROM {pairs}) GROUP BY ALL) b USING (pair_id)
    JOIN (SELECT pair_id, {count(src)} AS j FROM {pairs}) USING (pair_id)) r
  LEFT JOIN {table} x ON x.f = r.f AND x.e = r.e GROUP BY pair_id, r.e) GROUP BY pair_id""")


lexicon("st", "curated", "curated", "src", "tgt")
lexicon("ts", "curated", "curated", "tgt", "src")
lexicon_scores("lex_all", "st_t", "planted", "src", "tgt", "planted")
view("noisy_judged", "stats split", f"""
SELECT *, {verdict('R6')} AS rejected_by FROM stats WHERE pair_id IN (SELECT pair_id FROM split WHERE part >= 128)""")
view("noisy_alive", "noisy_judged", "SELECT pair_id, src, tgt, cls, n_src, n_tgt FROM noisy_judged WHERE rejected_by IS NULL")
lexicon_scores("lex_one", "st_t", "noisy_alive", "src", "tgt", "noisy_alive")
lexicon_scores("lex_two", "ts_t", "noisy_alive", "tgt", "src", "noisy_alive")
view("lex_scored", "lex_one lex_two noisy_alive", """
SELECT a.*, round((x.lp + y.lp) / 2, 6) AS score, (x.lp + y.lp) / 2 AS raw FROM noisy_alive a JOIN lex_one x USING (pair_id) JOIN lex_two y USING (pair_id)""")
view("lex_ranked", "noisy_judged lex_scored", """
SELECT j.pair_id, j.rejected_by, round(CASE WHEN j.rejected_by IS NULL THEN s.raw ELSE -1000.0 END, 6) AS score
FROM noisy_judged j LEFT JOIN lex_scored s USING (pair_id)""")
view("truth", "vocab", "SELECT s.word AS f, t.word AS e FROM vocab s JOIN vocab t ON s.rank = t.rank AND s.lang = 'de' AND t.lang = 'en'")

# Count models of order five on the curated pairs, numbers masked.


def masked(text: str) -> str:
    return f"""array_to_string(list_transform(string_split({text}, ' '), lambda w: CASE WHEN regexp_matches(w, '^[0-9]+([.,][0-9]+)*$') THEN '$num' ELSE w END), ' ')"""


def grams(pairs: str, text: str, n: int) -> str:
    return f"""
SELECT pair_id, i, k, array_to_string(t[i - k + 1:i - 1], ' ') AS h, t[i] AS w FROM (
  SELECT pair_id, t, i, unnest(range(1, least({n}, i) + 1)) AS k FROM (
    SELECT pair_id, t, unnest(range(2, len(t) + 1)) AS i FROM (
      SELECT pair_id, list_concat(['<s>'], string_split({text}, ' '), ['</s>']) AS t FROM {pairs} WHERE {text} <> '')))"""


def count_model(side: str) -> None:
    """Views of the model of one side, with the side's name in front."""
    p = f"{side}_"
    view(f"{p}text", "curated", rf"""
SELECT pair_id, {masked(side)} AS text FROM (SELECT *, string_split({side}, ' ') AS t FROM curated)
WHERE len(list_filter(range(1, len(t) - 1), lambda i: t[i] = t[i + 1] AND t[i] = t[i + 2])) = 0""")
    view(f"{p}grams", f"{p}text", f"SELECT k, h, w, count(*) AS c FROM ({grams(f'{p}text', 'text', 5)}) GROUP BY ALL")
    view(f"{p}adjusted", f"{p}grams", rf"""
SELECT g.k, g.h, g.w, g.c, CASE WHEN g.k = 5 OR g.h = '<s>' OR starts_with(g.h, '<s> ') THEN g.c ELSE coalesce(l.c, g.c) END AS a
FROM {p}grams g LEFT JOIN (SELECT k - 1 AS k, regexp_replace(h, '^\S+ ?', '') AS h, w, count(*) AS c FROM {p}grams WHERE k > 1 GROUP BY ALL) l
ON l.k = g.k AND l.h = g.h AND l.w = g.w""")
    view(f"{p}ones", f"{p}adjusted", "SELECT k, " + ", ".join(f"sum((a = {j})::BIGINT)::BIGINT AS n{j}" for j in (1, 2, 3, 4)) + f" FROM {p}adjusted GROUP BY k")
    view(f"{p}offs", f"{p}ones", f"""
SELECT k, CASE WHEN ok THEN x1 ELSE 0.5 END AS d1, CASE WHEN ok THEN x2 ELSE 1.0 END AS d2, CASE WHEN ok THEN x3 ELSE 1.5 END AS d3 FROM (
  SELECT *, coalesce(n1 > 0 AND n2 > 0 AND n3 > 0 AND x1 BETWEEN 0 AND 1 AND x2 BETWEEN 0 AND 2 AND x3 BETWEEN 0 AND 3, FALSE) AS ok FROM (
    SELECT *, 1 - 2 * y * n2 / nullif(n1, 0) AS x1, 2 - 3 * y * n3 / nullif(n2, 0) AS x2, 3 - 4 * y * n4 / nullif(n3, 0) AS x3 FROM (
      SELECT *, n1::DOUBLE / nullif(n1 + 2 * n2, 0) AS y FROM {p}ones)))""")
    view(f"{p}marked", f"{p}adjusted {p}offs", f"""
SELECT a.*, CASE least(a.a, 3) WHEN 1 THEN d1 WHEN 2 THEN d2 ELSE d3 END::DOUBLE AS d, a.k = 3 AND a.c <= 1 AS cut FROM {p}adjusted a JOIN {p}offs o USING (k)""")
    view(f"{p}contexts", f"{p}marked", f"SELECT k, h, sum(CASE WHEN cut THEN a::DOUBLE ELSE d END) / sum(a) AS g, sum(a) AS total FROM {p}marked GROUP BY k, h")
    view(f"{p}own_mass", f"{p}marked {p}contexts", f"""
SELECT m.k, m.h, m.w, m.cut, c.g, CASE WHEN cut THEN 0 ELSE (a - d) / total END AS u FROM {p}marked m JOIN {p}contexts c ON m.k = c.k AND m.h = c.h""")
    view(f"{p}unknown", f"{p}own_mass {p}contexts", f"SELECT (SELECT g FROM {p}contexts WHERE k = 1) / (SELECT count(*) + 1 FROM {p}own_mass WHERE k = 1) AS p")
    view(f"{p}level1", f"{p}own_mass {p}unknown", f"SELECT k, h, w, cut, u + (SELECT p FROM {p}unknown) AS p FROM {p}own_mass WHERE k = 1")
    for k in (2, 3, 4, 5):
        view(f"{p}level{k}", f"{p}own_mass {p}level{k - 1}", rf"""
SELECT o.k, o.h, o.w, o.cut, o.u + o.g * l.p AS p FROM {p}own_mass o JOIN {p}level{k - 1} l ON l.h = regexp_replace(o.h, '^\S+ ?', '') AND l.w = o.w WHERE o.k = {k}""")
    view(f"{p}model", " ".join(f"{p}level{k}" for k in range(1, 6)), " UNION ALL ".join(f"SELECT k, h, w, p FROM {p}level{k} WHERE NOT cut" for k in range(1, 6)))


def lm_scores(name: str, needs: str, pairs: str, side: str = "tgt") -> None:
    p = f"{side}_"
    view(f"{name}_n", needs, f"SELECT pair_id, {masked(side)} AS text FROM {pairs}")
    view(f"{name}_m", f"{p}model {p}contexts {name}_n", f"""
SELECT q.pair_id, q.i, q.k, m.p, c.g FROM ({grams(f'{name}_n', 'text', 5)}) q LEFT JOIN {p}model m ON m.k = q.k AND m.h = q.h AND m.w = q.w
LEFT JOIN {p}contexts c ON c.k = q.k AND c.h = q.h AND c.k > 1""")
    view(f"{name}_b", f"{name}_m {p}unknown", f"""
SELECT m.pair_id, m.i, coalesce(max(m.k) FILTER (m.p IS NOT NULL), 0) AS best, coalesce(arg_max(m.p, m.k) FILTER (m.p IS NOT NULL), (SELECT p FROM {p}unknown)) AS p
FROM {name}_m m GROUP BY m.pair_id, m.i""")
    view(f"{name}_t", f"{name}_m {name}_b", f"""
SELECT b.pair_id, b.i, ln(any_value(b.p)) + coalesce(sum(ln(m.g)) FILTER (m.k > b.best AND m.g IS NOT NULL), 0) AS lp
FROM {name}_b b JOIN {name}_m m ON m.pair_id = b.pair_id AND m.i = b.i GROUP BY b.pair_id, b.i, b.best""")


count_model("src")
count_model("tgt")
lm_scores("lp_all", "planted", "planted")
lm_scores("lp_held", "heldout", "heldout")
lm_scores("lp_held_src", "heldout", "heldout", "src")
lm_scores("lp_one", "noisy_alive", "noisy_alive", "src")
lm_scores("lp_two", "noisy_alive", "noisy_alive", "tgt")
view("lm_scored", "lp_one_t lp_two_t", """
SELECT pair_id, a.lp AS s, b.lp AS t FROM (SELECT pair_id, sum(lp) AS lp FROM lp_one_t GROUP BY pair_id) a JOIN (SELECT pair_id, sum(lp) AS lp FROM lp_two_t GROUP BY pair_id) b USING (pair_id)""")

lexicon_scores("alive_one", "st_t", "alive", "src", "tgt", "alive")
lexicon_scores("alive_two", "ts_t", "alive", "tgt", "src", "alive")
view("by_score", "alive alive_one alive_two", """
SELECT a.pair_id AS id, row_number() OVER (ORDER BY round((x.lp + y.lp) / 2, 6) DESC, a.pair_id) AS pair_id, src, tgt
FROM alive a JOIN alive_one x USING (pair_id) JOIN alive_two y USING (pair_id)""")
greedy("score_loo", "by_score", both_sides("by_score"))

# The noisy pairs after all rules but R5, and the scores of the systems that plain SQL can rank.

view("noisy_rest", "stats split", f"""
SELECT *, {verdict('R7')} AS broken_by FROM stats WHERE pair_id IN (SELECT pair_id FROM split WHERE part >= 128)""")
view("noisy_last", "noisy_rest", "SELECT pair_id, src, tgt FROM noisy_rest WHERE broken_by IS NULL")
greedy("noisy_loo", "noisy_last", both_sides("noisy_last"))
view("noisy_rules", "noisy_rest noisy_loo_lost", f"""
SELECT *, coalesce(broken_by, CASE WHEN pair_id IN (SELECT v // 2 FROM noisy_loo_lost) THEN 'R8' END) AS rejected_by,
  {hex_mod("'1:' || pair_id", 1, 12)}::DOUBLE AS drawn FROM noisy_rest""")
view("system_scores", "noisy_rules lex_one lex_two lm_scored", """
SELECT r.*, -drawn AS r, (m.s + m.t) / 2 AS lm, (x.lp + y.lp) / 2 AS lex, (m.s + m.t + x.lp + y.lp) / 4 AS joint
FROM noisy_rules r LEFT JOIN lm_scored m USING (pair_id) LEFT JOIN lex_one x USING (pair_id) LEFT JOIN lex_two y USING (pair_id)""")

# Measures.

view("hyps", "heldout", """
SELECT pair_id AS seg_id, tgt AS ref, array_to_string(list_transform(string_split(tgt, ' '), lambda w, i: CASE WHEN (i - 1 + pair_id) % 7 = 0 THEN 'xx' ELSE w END), ' ') AS hyp FROM heldout""")


def bleu_grams(col: str) -> str:
    return f"""SELECT seg_id, k, array_to_string(t[i:i + k - 1], ' ') AS g, count(*) AS c FROM (
  SELECT seg_id, t, k, unnest(range(1, len(t) - k + 2)) AS i FROM (SELECT seg_id, string_split({col}, ' ') AS t, unnest([1, 2, 3, 4]) AS k FROM hyps)) GROUP BY ALL"""


view("bleu_k", "hyps", f"""
SELECT k, sum(h.c) AS total, sum(least(h.c, coalesce(r.c, 0))) AS hit FROM ({bleu_grams('hyp')}) h LEFT JOIN ({bleu_grams('ref')}) r USING (seg_id, k, g) GROUP BY k""")


def subsample(ranked: str, budget: str) -> str:
    return f"""SELECT pair_id FROM (SELECT pair_id, sum(n_tgt) OVER (ORDER BY score DESC, pair_id ROWS UNBOUNDED PRECEDING) AS run FROM {ranked})
WHERE run <= {budget}"""


def budget(pairs: str, share: str) -> str:
    return f"(SELECT floor(sum({count('tgt')}) * {share})::BIGINT FROM {pairs})"


ENTITIES = [
    ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&apos;", "''"), ("&#39;", "''"), ("&#124;", "|"), ("&#91;", "["), ("&#93;", "]"),
    ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&"),
]


def _unescaped(text: str) -> str:
    for name, symbol in ENTITIES:
        text = f"replace({text}, '{name}', '{symbol}')"
    return text


_PLAIN = "regexp_replace(regexp_replace(coalesce(html, ''), '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', chr(10), 'g')"
VIEWS["page_pieces"] = ([], VIEWS["page_pieces"][1].replace("@UNESCAPED@", _unescaped(_PLAIN)))


def oracle_sql() -> dict[str, str]:
    out = {
        "prep_normalize": "SELECT doc_id, md5(replace(translate(text, chr(173) || chr(8203), ''), '#', '_')) AS text_md5 FROM documents",
        "prep_unescape_pages": f"SELECT page_id, md5({squeezed(_unescaped('html'))}) AS text_md5 FROM pages",
    }

    def add(name, needs, sql):
        out[name] = assembled(sql, needs)

    add("prep_tokenize", "sentences", "SELECT lang, count(*) AS sentences, sum(n)::BIGINT AS tokens, count(DISTINCT text) AS distinct_texts FROM sentences GROUP BY lang")
    casing = """SELECT lower, surface, n FROM (SELECT *, row_number() OVER (PARTITION BY lower ORDER BY n DESC, surface) AS r FROM (
  SELECT lower(w) AS lower, w AS surface, count(*) AS n FROM (SELECT unnest(string_split(text, ' ')) AS w FROM sentences) GROUP BY ALL)) WHERE r = 1"""
    add("prep_casing_model", "sentences", casing)
    add("prep_casing_apply", "sentences", f"""SELECT pair_id, md5(string_agg(coalesce(m.surface, w), ' ' ORDER BY k)) AS text_md5 FROM (
  SELECT doc_id * 100000 + sn AS pair_id, unnest(string_split(text, ' ')) AS w, generate_subscripts(string_split(text, ' '), 1) AS k FROM sentences) x
LEFT JOIN ({casing}) m ON m.lower = lower(x.w) GROUP BY pair_id""")
    add("prep_mask_numbers", "sentences", r"""SELECT doc_id, sn::BIGINT AS sn, md5(array_to_string(list_transform(string_split(text, ' '),
  lambda w: CASE WHEN regexp_matches(w, '^[0-9]+([.,][0-9]+)*$') THEN '$num' ELSE w END), ' ')) AS text_md5 FROM sentences""")
    add("prep_drop_repetitions", "sentences", """SELECT lang, count(*) AS sentences FROM (SELECT lang, string_split(text, ' ') AS t FROM sentences)
WHERE len(list_filter(range(1, len(t) - 1), lambda i: t[i] = t[i + 1] AND t[i] = t[i + 2])) = 0 GROUP BY lang""")

    keeps = {
        "rule_min_words": KEEP["R1"], "rule_avg_word_length": KEEP["R2"], "rule_length_ratio": KEEP["R3"],
        "rule_length_ratio_unsmoothed": "10 * greatest(n_src, n_tgt) <= 17 * least(n_src, n_tgt)", "rule_max_tokens": KEEP["R4"],
        "rule_copy_distance": KEEP["R6"], "rule_copy_distance_abs": "d > 1", "rule_copy_distance_rel": "20 * d > 3 * (n_src + n_tgt)",
        "rule_word_token_ratio": KEEP["R7"],
    }
    for name, keep in keeps.items():
        add(name, "stats", f"SELECT pair_id, {keep} AS kept FROM stats")
    add("cascade_verdict", "judged", "SELECT pair_id, rejected_by FROM judged")
    flags = ", ".join(f"CASE WHEN NOT ({c}) THEN '{r}' END" for r, c in KEEP.items())
    add("sql_verdict", "judged", "SELECT pair_id, rejected_by FROM judged")
    add("stream_near_dedup", "alive loo_lost", redundant("loo_lost"))
    add("stream_judged", "judged", "SELECT pair_id, rejected_by FROM judged WHERE pair_id IN (SELECT event_id FROM events)")
    add("stream_lexicon_scores", "lex_all", "SELECT pair_id, round(lp, 6) AS lp_lex_s2t FROM lex_all WHERE pair_id IN (SELECT event_id FROM events)")
    add("sql_ranked", "lex_ranked", "SELECT pair_id, row_number() OVER (ORDER BY score DESC, pair_id) AS rank FROM lex_ranked")
    add("sql_selected", "lex_scored noisy", subsample("lex_scored", budget("noisy", "0.2")))
    add("rule_overlap", "stats", f"SELECT concat_ws('+', {flags}) AS broken, count(*) AS pairs FROM stats GROUP BY 1")
    add("w8_copy_histogram", "stats", "SELECT least(floor(100 * d / (n_src + n_tgt)), 100)::INTEGER AS bucket, count(*) AS pairs FROM stats GROUP BY 1")
    add("cascade_funnel_planted", "judged loo_lost", funnel("judged", "loo_lost"))
    add("cascade_funnel_zip", "zipped_judged zipped_loo_lost", funnel("zipped_judged", "zipped_loo_lost"))
    add("cascade_funnel_turns", "turns_judged turns_loo_lost", funnel("turns_judged", "turns_loo_lost"))

    add("dedup_leave_one_out", "alive loo_lost", redundant("loo_lost"))
    add("dedup_incremental", "alive loo_lost", redundant("loo_lost"))
    add("dedup_with_full", "alive full_lost", redundant("full_lost"))
    add("dedup_sides_apart", "alive apart_lost", redundant("apart_lost"))
    add("dedup_lowercase", "alive lowered_lost", redundant("lowered_lost"))
    add("dedup_pair_unit", "alive unit_lost own", "SELECT pair_id, pair_id IN (SELECT v FROM unit_lost) OR pair_id IN (SELECT v FROM own) AS redundant FROM alive")
    add("dedup_exact", "alive", f"""SELECT pair_id, bool_or(v <> first) AS redundant FROM (
  SELECT v // 2 AS pair_id, v, min(v) OVER (PARTITION BY text) AS first FROM ({both_sides('alive')})) GROUP BY pair_id""")
    add("dedup_exact_pair", "alive", "SELECT pair_id, pair_id <> min(pair_id) OVER (PARTITION BY src, tgt) AS redundant FROM alive")
    add("dedup_cost", "loo_g alive", """SELECT sentences, signatures, contested, floor(sentences * (sentences - 1) / 2)::BIGINT AS comparisons_avoided FROM (
  SELECT 2 * (SELECT count(*) FROM alive) AS sentences, count(*) AS signatures, count(*) FILTER (c > 1) AS contested FROM (SELECT count(*) OVER (PARTITION BY s) AS c FROM loo_g))""")
    add("dedup_part_names", "parts_lost", """SELECT kind, count(*) AS parts, sum((p_partkey IN (SELECT v FROM parts_lost))::BIGINT)::BIGINT AS redundant
FROM (SELECT p_partkey, substr(p_type, 1, 8) AS kind FROM part) GROUP BY ROLLUP (kind)""")

    add("dedup_by_score", "by_score score_loo_lost", "SELECT id AS pair_id, pair_id IN (SELECT v // 2 FROM score_loo_lost) AS redundant FROM by_score")
    add("dedup_turns", "turns turns_loo_lost", "SELECT pair_id, pair_id IN (SELECT v // 2 FROM turns_loo_lost) AS redundant FROM turns")
    add("dedup_pages", "page_sentences pages_loo_lost", "SELECT v, v IN (SELECT v FROM pages_loo_lost) AS redundant FROM page_sentences")
    words = parted("name")
    add("star_names", "", f"""SELECT kind, r_name, n_name, count(*) AS names, sum({count(words)})::BIGINT AS tokens, sum({letters(words, chr(92) + 'p{L}')})::BIGINT AS words
FROM (SELECT 'customer' AS kind, c_nationkey AS k, c_name AS name FROM customer UNION ALL SELECT 'supplier', s_nationkey, s_name FROM supplier)
JOIN nation ON k = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (kind, r_name, n_name)""")
    add("corpus_cube", "sentences", """SELECT lang, size, count(*) AS sentences, sum(n)::BIGINT AS tokens, max(n)::BIGINT AS longest FROM (
  SELECT *, CASE WHEN n < 3 THEN 'short' WHEN n <= 50 THEN 'fit' ELSE 'long' END AS size FROM sentences) GROUP BY CUBE (lang, size)""")
    add("lm_ngram_counts", "tgt_grams", "SELECT k::INTEGER AS k, count(*) AS types, sum(c)::BIGINT AS tokens FROM tgt_grams GROUP BY k")
    add("lm_discounts", "tgt_ones", "SELECT k::INTEGER AS k, n1, n2, n3, n4 FROM tgt_ones")
    add("lm_score_pairs", "lp_all_t", "SELECT pair_id, round(sum(lp), 6) AS lp, count(*) AS n_scored FROM lp_all_t GROUP BY pair_id")
    add("lm_perplexity", "lp_held_t", "SELECT count(*) AS tokens, round(sum(lp), 6) AS lp, round(exp(-sum(lp) / count(*)), 6) AS perplexity FROM lp_held_t")

    add("lm_perplexity_src", "lp_held_src_t", "SELECT count(*) AS tokens, round(sum(lp), 6) AS lp, round(exp(-sum(lp) / count(*)), 6) AS perplexity FROM lp_held_src_t")
    add("lex_train_s2t", "st_t", "SELECT f, e, round(t, 6) AS t FROM st_t")
    add("lex_train_t2s", "ts_t", "SELECT f, e, round(t, 6) AS t FROM ts_t")
    add("lex_score_pairs", "lex_all", "SELECT pair_id, round(lp, 6) AS lp_lex_s2t FROM lex_all")
    add("lex_accuracy", "st_t truth", """SELECT count(*) AS words, round(avg((best = e)::INTEGER::DOUBLE), 6) AS accuracy FROM (
  SELECT f, e AS best FROM (SELECT *, row_number() OVER (PARTITION BY f ORDER BY round(t, 9) DESC, e DESC) AS r FROM st_t WHERE f <> '') WHERE r = 1) JOIN truth USING (f)""")

    add("lm_pair_score", "lm_scored", "SELECT pair_id, round(s, 6) AS lp_lm_src, round(t, 6) AS lp_lm_tgt, round((s + t) / 2, 6) AS score FROM lm_scored")
    chosen = """count(*) AS pairs, sum(n_tgt)::BIGINT AS tgt_tokens, {mean}round(avg((cls IN ('clean', 'exact_dup', 'near_dup'))::INTEGER::DOUBLE), 6) AS clean_share"""
    for name, share in (("", "0.02"), ("_large", "0.2")):
        cut = f"(SELECT *, sum(n_tgt) OVER (ORDER BY score DESC, pair_id ROWS UNBOUNDED PRECEDING) AS run FROM {{rows}}) WHERE run <= {budget('noisy', share)}"
        parts = []
        for title, broken in (("unfiltered", "TRUE"), ("R1-R4", "rejected_by > 'R5'"), ("R1-R4 R6", "rejected_by > 'R6'"), ("R1-R4 R6-R7", "rejected_by > 'R7'"), ("R1-R4 R6-R8", "FALSE")):
            rows = f"(SELECT *, drawn AS score FROM noisy_rules WHERE rejected_by IS NULL OR {broken})"
            parts.append(f"SELECT '{title}' AS rules, {chosen.format(mean='')} FROM {cut.format(rows=rows)}")
        add(f"w{3 if name else 2}_prefix_random_plain", "noisy_rules noisy", " UNION ALL ".join(parts))
        for k, column, last in ((1, "r", "R7"), (2, "lm", "R7"), (4, "lex", "R7"), (6, "joint", "R7"), (7, "joint", "R8"), (8, "joint", "")):
            kept = "rejected_by IS NULL" + (f" OR rejected_by >= '{last}'" if last else "")
            rows = f"(SELECT *, round({column}, 6) AS score FROM system_scores WHERE {kept})"
            mean = "round(avg(n_tgt), 6) AS mean_tokens, "
            add(f"w4_{k}_plain{name}", "system_scores noisy", f"SELECT 'w4_{k}' AS system, {chosen.format(mean=mean)} FROM {cut.format(rows=rows)}")
    add("rank_combine", "lex_scored", "SELECT pair_id, score FROM lex_scored")
    add("rank_combine_normalized", "lex_scored", "SELECT pair_id, round(raw / (n_src + n_tgt + 2), 6) AS score FROM lex_scored")
    add("rank_penalized", "lex_ranked", "SELECT pair_id, rejected_by, score FROM lex_ranked")
    add("rank_full", "lex_ranked", "SELECT pair_id, row_number() OVER (ORDER BY score DESC, pair_id) AS rank FROM lex_ranked")
    for name, share in (("small", "0.02"), ("large", "0.2")):
        add(f"select_budget_{name}", "lex_scored noisy", subsample("lex_scored", budget("noisy", share)))
    random = f"SELECT pair_id, {count('tgt')} AS n_tgt, {hex_mod(chr(39) + '1:' + chr(39) + ' || pair_id', 1, 12)} AS score FROM planted"
    add("select_random", "planted", subsample(f"({random})", budget("planted", "0.02")))

    drawn = f"(SELECT pair_id, n_tgt, {hex_mod(chr(39) + '1:' + chr(39) + ' || pair_id', 1, 12)} AS score FROM lex_scored)"
    large = budget("noisy", "0.2")
    add("select_agreement", "lex_scored noisy", f""", o AS ({subsample('lex_scored', large)}), t AS ({subsample(drawn, large)})
SELECT 'both' AS selected, count(*) AS pairs FROM o WHERE pair_id IN (SELECT pair_id FROM t) UNION ALL
SELECT 'ranked_alone', count(*) FROM o WHERE pair_id NOT IN (SELECT pair_id FROM t) UNION ALL
SELECT 'random_alone', count(*) FROM t WHERE pair_id NOT IN (SELECT pair_id FROM o)""")
    ps = ", ".join(f"max(hit / total) FILTER (k = {k}) AS p{k}" for k in (1, 2, 3, 4))
    add("measure_bleu", "bleu_k hyps", f""", o AS (SELECT {ps} FROM bleu_k),
z AS (SELECT CASE WHEN sum({count('hyp')}) > sum({count('ref')}) THEN 1.0 ELSE exp(1 - sum({count('ref')}) / sum({count('hyp')})) END AS bp FROM hyps)
SELECT round(p1, 6) AS p1, round(p2, 6) AS p2, round(p3, 6) AS p3, round(p4, 6) AS p4, round(bp, 6) AS bp,
  round(100 * bp * exp((ln(p1) + ln(p2) + ln(p3) + ln(p4)) / 4), 6) AS bleu FROM o, z""")
    changed = "list_sum(list_transform(string_split(ref, ' '), lambda w, i: (w <> string_split(hyp, ' ')[i])::INTEGER))"
    add("measure_ter_no_shifts", "hyps", f"""SELECT edits, words, round(100.0::DOUBLE * edits / words, 6) AS ter FROM (
  SELECT sum({changed})::BIGINT AS edits, sum({count('ref')})::BIGINT AS words FROM hyps)""")
    add("measure_noise_pr", "judged", """, p AS (SELECT cls, count(*) AS pairs, count(*) FILTER (rejected_by IS NULL) AS kept FROM judged GROUP BY cls)
SELECT cls, pairs, kept, round(kept / pairs, 6) AS kept_share, NULL::DOUBLE AS precision, NULL::DOUBLE AS recall FROM p UNION ALL
SELECT 'all', sum(pairs)::BIGINT, sum(kept)::BIGINT, round(sum(kept) / sum(pairs), 6), round(sum(kept) FILTER (cls = 'clean') / sum(kept), 6),
  round(sum(kept) FILTER (cls = 'clean') / sum(pairs) FILTER (cls = 'clean'), 6) FROM p""")
    add("measure_auc", "lex_scored", """, g AS (SELECT score, count(*) FILTER (cls = 'clean') AS g, count(*) FILTER (cls <> 'clean') AS b FROM lex_scored GROUP BY score),
r AS (SELECT *, coalesce(sum(b) OVER (ORDER BY score ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS lower FROM g)
SELECT sum(g)::BIGINT AS good, sum(b)::BIGINT AS bad, round(sum(g * (lower + 0.5::DOUBLE * b)) / (sum(g) * sum(b)), 6) AS auc FROM r""")
    add("measure_selected_length", "judged", "SELECT count(*) AS pairs, round(avg(n_tgt), 6) AS mean_tokens FROM judged WHERE rejected_by IS NULL")
    return out
