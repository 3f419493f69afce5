"""SQL for DuckDB that answers the registered queries by plain means: windows and distances, regular expressions, a recursive parse."""

from __future__ import annotations

#: The letters beyond ASCII in the given tables. DuckDB's distance counts bytes, so they are put to one byte each.
_WIDE = "ÄÇÈÉÊÍÑÓÖÜßäçèéêíñóöü"
_IMAGES = [1, 2, 3, 4, 5, 6, 7, 8, *range(14, 27)]
NARROW = "translate({}, '" + _WIDE + "', " + "||".join(f"chr({c})" for c in _IMAGES) + ")"

CONVERSATIONS = "SELECT conv_id * 1000 + turn AS id, text FROM conversations"
BENCHMARK = "SELECT item_id AS id, text FROM benchmark"
PARTS = "SELECT p_partkey AS id, p_name AS text FROM part"
CUSTOMERS = "SELECT c_custkey AS id, c_name AS text FROM customer"
URLS = "SELECT page_id AS id, url AS text FROM pages"
HTML = "SELECT page_id AS id, html AS text FROM pages"
DOCUMENTS = "SELECT doc_id AS id, text FROM documents"
EVENTS = "SELECT user_id AS id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS text FROM events GROUP BY user_id"
_ACGT = "acgtacgtacgtacgtacgtacgtac"
DNA = f"SELECT conv_id * 1000 + turn AS id, translate(lower(text), 'abcdefghijklmnopqrstuvwxyz', '{_ACGT}') AS text FROM conversations"


def quoted(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def narrow(s: str) -> str:
    return NARROW.format(quoted(s))


def approx(source: str, pattern: str, k: int, columns: str = "id, j AS end_pos") -> str:
    """All ends j whose window of some length from m - k to m + k is within k."""
    m = len(pattern)
    if k >= m:
        return f"SELECT {columns} FROM (SELECT id, unnest(range(1, len(text) + 1)) AS j FROM ({source}))"
    hits = " OR ".join(f"(j >= {n} AND levenshtein(substr(t, j - {n - 1}, {n}), p) <= {k})" for n in range(max(1, m - k), m + k + 1))
    return f"SELECT {columns} FROM (SELECT id, t, {narrow(pattern)} AS p, unnest(range(1, len(t) + 1)) AS j FROM (SELECT id, {NARROW.format('text')} AS t FROM ({source}))) WHERE {hits}"


def starts(source: str, pattern: str, k: int) -> str:
    """(id, end_pos, start_pos, distance) of all starts."""
    m = len(pattern)
    parts = [f"SELECT id, j AS end_pos, CAST(j - {n - 1} AS INTEGER) AS start_pos, CAST(levenshtein(substr(t, j - {n - 1}, {n}), p) AS INTEGER) AS distance FROM e WHERE j >= {n}" for n in range(max(1, m - k), m + k + 1)]
    return f"WITH e AS (SELECT id, t, {narrow(pattern)} AS p, unnest(range(1, len(t) + 1)) AS j FROM (SELECT id, {NARROW.format('text')} AS t FROM ({source}))) SELECT * FROM ({' UNION ALL '.join(parts)}) WHERE distance <= {k}"


def regex(source: str, expression: str, longest: int | None) -> str:
    """All ends j at which a substring of at most `longest` characters (None: any) matches."""
    window = f"substr(t, greatest(1, j - {longest - 1}), least({longest}, j))" if longest else "substr(t, 1, j)"
    return f"SELECT id, j AS end_pos FROM (SELECT id, t, unnest(range(1, len(t) + 1)) AS j FROM (SELECT id, {NARROW.format('text')} AS t FROM ({source}))) WHERE regexp_matches({window}, {quoted(f'(?s)(?:{expression})' + chr(92) + 'z')})"


def exact(source: str, pattern: str) -> str:
    """Ends of a pattern that cannot overlap itself, from the pieces between its occurrences."""
    m = len(pattern)
    return f"WITH s AS (SELECT id, string_split(text, {quoted(pattern)}) AS x FROM ({source})) SELECT id, CAST(list_sum(list_transform(x[1:i], lambda y: len(y))) + i * {m} AS BIGINT) AS end_pos FROM (SELECT id, x, unnest(range(1, len(x))) AS i FROM s)"


def parse(source: str) -> str:
    """A recursive parse: CTE `elc` (id, e, ref, label, u, l, phrase), an element of every text a step."""
    return f"""WITH RECURSIVE walk AS (
  SELECT id, text, CAST(1 AS BIGINT) AS pos, 0 AS e, MAP {{'': 0}} AS d, CAST(0 AS BIGINT) AS deep, 0 AS ref, '' AS label, CAST(0 AS BIGINT) AS u, CAST(0 AS BIGINT) AS l, '' AS phrase FROM ({source}) WHERE text IS NOT NULL
  UNION ALL
  SELECT id, text, pos + n + 1, e + 1, map_concat(d, MAP {{substr(text, pos, n + 1): e + 1}}), greatest(deep, n + 1), d[substr(text, pos, n)], substr(text, pos + n, 1), pos, n + 1, substr(text, pos, n + 1)
  FROM (SELECT *, list_max(list_filter(range(0, least(deep, len(text) - pos) + 1), lambda x: map_contains(d, substr(text, pos, x)))) AS n FROM walk WHERE pos <= len(text))
), elc AS (SELECT id, e, ref, label, u, l, phrase FROM walk WHERE e > 0)
"""


def parse_long(source: str) -> str:
    """CTE `elc` of `parse` for longer texts: the known phrases stand in one string, each between two control characters and with its element's number."""
    return f"""WITH RECURSIVE walk AS (
  SELECT id, text, CAST(1 AS BIGINT) AS pos, 0 AS e, chr(1) || chr(2) || '000000' AS d, CAST(0 AS BIGINT) AS deep, 0 AS ref, '' AS label, CAST(0 AS BIGINT) AS u, CAST(0 AS BIGINT) AS l, '' AS phrase FROM ({source}) WHERE text IS NOT NULL
  UNION ALL
  SELECT id, text, pos + n + 1, e + 1, d || chr(1) || substr(text, pos, n + 1) || chr(2) || lpad(CAST(e + 1 AS VARCHAR), 6, '0'), greatest(deep, n + 1), CAST(substr(d, instr(d, chr(1) || substr(text, pos, n) || chr(2)) + n + 2, 6) AS INTEGER), substr(text, pos + n, 1), pos, n + 1, substr(text, pos, n + 1)
  FROM (SELECT *, list_max(list_filter(range(0, least(deep, len(text) - pos) + 1), lambda x: contains(d, chr(1) || substr(text, pos, x) || chr(2)))) AS n FROM walk WHERE pos <= len(text))
), elc AS (SELECT id, e, ref, label, u, l, phrase FROM walk WHERE e > 0)
"""


def parse_implicit(source: str) -> str:
    """CTE `ilc` (id, e, code): the longest known phrase, then that phrase and the next character are added."""
    return f"""WITH RECURSIVE begun AS (SELECT id, text, list_sort(list_distinct(string_split(text, ''))) AS a FROM ({source}) WHERE text IS NOT NULL AND text <> ''),
walk AS (
  SELECT id, text, CAST(1 AS BIGINT) AS pos, 0 AS e, len(a) AS size, map_from_entries(list_transform(a, lambda c, i: struct_pack(k := c, v := CAST(i AS INTEGER)))) AS d, CAST(1 AS BIGINT) AS deep, 0 AS code FROM begun
  UNION ALL
  SELECT id, text, pos + n, e + 1, size + 1, map_concat(d, MAP {{substr(text, pos, n + 1): CAST(size + 1 AS INTEGER)}}), greatest(deep, n + 1), d[substr(text, pos, n)]
  FROM (SELECT *, list_max(list_filter(range(1, least(deep, len(text) - pos + 1) + 1), lambda x: map_contains(d, substr(text, pos, x)))) AS n FROM walk WHERE pos <= len(text))
), ilc AS (SELECT id, e, code FROM walk WHERE e > 0)
"""


def anchors(source: str, tau: int) -> str:
    """Closed form on top of the parse: depth a multiple of tau, and a descendant tau - 1 below; the root besides."""
    return parse(source) + f""", h AS (SELECT a.id, a.e, a.l, max(b.l) - a.l AS height FROM elc a JOIN elc b ON a.id = b.id AND b.e >= a.e AND starts_with(b.phrase, a.phrase) GROUP BY a.id, a.e, a.l)
SELECT id, CAST(e AS INTEGER) AS node_id, CAST(l AS INTEGER) AS depth FROM h WHERE l % {tau} = 0 AND height >= {tau - 1}
UNION ALL SELECT id, 0, 0 FROM (SELECT DISTINCT id FROM elc)"""


def pieces(pattern: str, k: int) -> list[tuple[int, str]]:
    """k + 1 pieces of the pattern, each with the number of characters before it."""
    size, rest = divmod(len(pattern), k + 1)
    out, at = [], 0
    for i in range(k + 1):
        n = size + (i < rest)
        out.append((at, pattern[at : at + n]))
        at += n
    return out


def places(word: str) -> str:
    """(id, i): where a word begins in the texts t of `s`, from the pieces between occurrences of its longest start that cannot overlap itself."""
    start = max((word[:n] for n in range(1, len(word) + 1) if not any(word[:n][:b] == word[:n][-b:] for b in range(1, n))), key=len)
    n = len(start)
    cut = f"SELECT id, unnest(y) AS x, unnest(range(1, len(y) + 1)) AS e, len(y) AS c FROM (SELECT id, string_split(t, {narrow(start)}) AS y FROM s)"
    found = f"SELECT id, CAST(sum(len(x) + {n}) OVER (PARTITION BY id ORDER BY e) - {n - 1} AS BIGINT) AS i FROM ({cut}) QUALIFY e < c"
    return found if start == word else f"SELECT f.id, i FROM ({found}) f JOIN s ON f.id = s.id WHERE substr(t, i, {len(word)}) = {narrow(word)}"


def approx_filtered(source: str, pattern: str, k: int) -> str:
    """The ends of `approx` for whole long texts: one of k + 1 pieces occurs unchanged in every match, so only ends near pieces are measured."""
    m = len(pattern)
    near = " UNION ALL ".join(f"SELECT id, unnest(range(i + {m - 1 - at - k}, i + {m - at + k})) AS j FROM ({places(x)})" for at, x in pieces(pattern, k))
    hits = " OR ".join(f"(j >= {n} AND levenshtein(substr(t, j - {n - 1}, {n}), {narrow(pattern)}) <= {k})" for n in range(max(1, m - k), m + k + 1))
    return f"WITH s AS (SELECT id, {NARROW.format('text')} AS t FROM ({source})), c AS (SELECT DISTINCT id, j FROM ({near})) SELECT id, j AS end_pos FROM c JOIN s USING (id) WHERE j BETWEEN 1 AND len(t) AND ({hits})"


def words(source: str, language: list[str]) -> str:
    """All ends of the words of a finite language."""
    each = " UNION ALL ".join(f"SELECT id, i + {len(w) - 1} AS end_pos FROM ({places(w)})" for w in language)
    return f"WITH s AS (SELECT id, {NARROW.format('text')} AS t FROM ({source})) SELECT DISTINCT id, end_pos FROM ({each})"


def nearest(source: str, tau: int) -> str:
    """Each element's nearest anchor: the longest phrase at or above it whose element is one."""
    closed = anchors(source, tau).replace("SELECT id, CAST(e AS INTEGER) AS node_id", ", c AS (SELECT id, CAST(e AS INTEGER) AS node_id", 1)
    return closed + """), p AS (SELECT c.id, node_id, depth, coalesce(phrase, '') AS phrase FROM c LEFT JOIN elc ON c.id = elc.id AND node_id = e)
SELECT elc.id, e AS elem_no, arg_max(node_id, depth) AS anchor, CAST(min(l - depth) AS INTEGER) AS hops FROM elc JOIN p ON elc.id = p.id AND (node_id = e OR depth < l AND starts_with(elc.phrase, p.phrase)) GROUP BY elc.id, e"""


def shortcuts(source: str, tau: int, width: int) -> str:
    """Anchors with their length and, if longer than `width`, the element of their first `width` characters."""
    closed = anchors(source, tau).replace("SELECT id, CAST(e AS INTEGER) AS node_id", ", c AS (SELECT id, CAST(e AS INTEGER) AS node_id", 1)
    return closed + f""") SELECT c.id, node_id, depth AS len, CASE WHEN depth > {width} THEN (SELECT CAST(min(b.e) AS INTEGER) FROM elc a JOIN elc b ON a.id = b.id AND b.phrase = substr(a.phrase, 1, {width}) WHERE a.id = c.id AND a.e = node_id) END AS shortcut FROM c"""


def many(source: str, patterns: list[tuple[int, str, int]]) -> str:
    return " UNION ALL ".join(f"({approx(source, p, k, f'id, {i} AS pattern_id, j AS end_pos')})" for i, p, k in patterns)


def sizes_of_windows(source: str, width: int) -> str:
    """Lengths of the first `width` characters of each phrase and of the last `width` up to its end."""
    return parse_long(source) + f"SELECT id, e AS elem_no, CAST(least(l, {width}) AS INTEGER) AS prefix, CAST(least(u + l - 1, {width}) AS INTEGER) AS suffix FROM elc"


def descriptions(source: str, pattern: str, k: int) -> str:
    """Each element with its windows of m + k characters, the ends of matches in its phrase, in the windows where it meets the text before it, and in the text."""
    m, w = len(pattern), len(pattern) + k

    def ends(of: str) -> str:
        hits = " OR ".join(f"(j >= {n} AND levenshtein(substr({of}, j - {n - 1}, {n}), {quoted(pattern)}) <= {k})" for n in range(m - k, w + 1))
        return f"list_filter(range(1, len({of}) + 1), lambda j: {hits})"

    def line(c: str) -> str:
        return f"coalesce(array_to_string({c}, ','), '') AS {c}"

    plain = NARROW.format("text")
    return parse_long(source) + f""", t AS (SELECT elc.*, text, substr({plain}, u, l) AS own, substr({plain}, greatest(1, u - {w}), least({w}, u - 1)) AS before FROM elc JOIN ({source}) s ON elc.id = s.id),
x AS (SELECT *, {ends('own')} AS mi, {ends(f'(before || substr(own, 1, {w}))')} AS mo FROM t),
y AS (SELECT *, list_sort(list_distinct(list_concat(list_transform(mi, lambda j: j + u - 1), list_transform(list_filter(mo, lambda j: j > len(before)), lambda j: j + u - 1 - len(before))))) AS m FROM x)
SELECT id, e AS elem_no, CAST(u AS INTEGER) AS u, CAST(l AS INTEGER) AS l, substr(phrase, 1, {w}) AS rpre, substr(text, greatest(1, u + l - {w}), least({w}, u + l - 1)) AS rsuf, {line('mi')}, {line('mo')}, {line('m')} FROM y"""


def state_sets(source: str) -> str:
    """States of (b|n)an, numbered as its automaton is built, after each element: what they are the last three characters tell."""
    return parse_long(source) + f""", x AS (SELECT elc.id, e, substr(text, greatest(1, u + l - 3), least(3, u + l - 1)) AS t FROM elc JOIN ({source}) s ON elc.id = s.id)
SELECT id, e AS elem_no, '0,1' || if(suffix(t, 'b'), ',2', '') || ',3' || if(suffix(t, 'n'), ',4', '') || if(suffix(t, 'b') OR suffix(t, 'n'), ',5', '') || if(suffix(t, 'ba') OR suffix(t, 'na'), ',6', '') || if(t IN ('ban', 'nan'), ',7', '') AS states FROM x"""


def last_matches(source: str) -> str:
    """For each element and state of (b|n)an the deepest node at or above it whose phrase leads from the state to the end."""
    words = "(0, 'ban'), (0, 'nan'), (1, 'ban'), (2, 'an'), (3, 'nan'), (4, 'an'), (5, 'an'), (6, 'n')"
    return parse_long(source) + f""", nodes AS (SELECT id, phrase, min(e) AS node FROM elc GROUP BY id, phrase)
SELECT elc.id, e AS elem_no, state, node FROM elc JOIN (VALUES {words}) AS w(state, word) ON starts_with(elc.phrase, word) JOIN nodes n ON n.id = elc.id AND n.phrase = word
UNION ALL SELECT id, e, 7, 0 FROM elc"""
