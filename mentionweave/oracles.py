"""DuckDB SQL twins of the registered queries, put together from named CTEs."""

from __future__ import annotations

from .functions import lexicons as lex
from .operators.mentions import BASE


def _in(words) -> str:
    return "(" + ", ".join(f"'{w}'" for w in words) + ")"


def _case(column: str, mapping: dict) -> str:
    return "CASE " + " ".join(f"WHEN {column} = '{k}' THEN '{v}'" for k, v in mapping.items() if v is not None) + " END"


_DRAW = "(doc_id * 2654435761) % 1000003"
_PRON = lambda i: _case("norm_text", {w: v[i] for w, v in lex.PRONOUNS.items()})

#: Each CTE and those it needs.
CTES: dict[str, tuple[tuple[str, ...], str]] = {
    "lines": ((), """SELECT l_orderkey AS doc_id, sent_id, (l_orderkey + 3 * sent_id) % 4 AS t, l_partkey, l_suppkey, o_custkey, p_name, s_name FROM (
        SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice) AS sent_id FROM lineitem)
        JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey"""),
    "heads": ((), """SELECT o_orderkey AS doc_id, o_custkey, c_name, c_mktsegment, n_name, n_nationkey, n_regionkey AS region FROM orders JOIN customer ON o_custkey = c_custkey
        JOIN nation ON c_nationkey = n_nationkey WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)"""),
    "sents": (("lines", "heads"), """SELECT doc_id, CAST(0 AS BIGINT) AS sent_id, c_name || ' of ' || n_name || ' , a ' || lower(c_mktsegment) || ' buyer , placed an order .' AS text FROM heads
        UNION ALL SELECT doc_id, sent_id, CASE t WHEN 0 THEN 'Customer ' || o_custkey || ' bought the ' || p_name || ' from ' || s_name || ' .'
        WHEN 1 THEN 'It bought the ' || split_part(p_name, ' ', 2) || ' that Supplier ' || l_suppkey || ' made .'
        WHEN 2 THEN s_name || ' said it shipped the ' || p_name || ' .'
        ELSE 'Customer ' || o_custkey || ' told Supplier ' || l_suppkey || ' that the ' || p_name || ' was late .' END FROM lines"""),
    "gold": (("lines", "heads"), f"""SELECT doc_id, e AS entity_id, CAST(sent_id * {BASE} + tok AS BIGINT) AS mention_id FROM (
        SELECT doc_id, sent_id, unnest(['C:' || o_custkey, 'P:' || l_partkey, 'S:' || l_suppkey]) AS e, unnest([2, 6, 8]) AS tok FROM lines WHERE t = 0
        UNION ALL SELECT doc_id, sent_id, unnest(['C:' || o_custkey, 'P:' || l_partkey, 'P:' || l_partkey, 'S:' || l_suppkey]), unnest([1, 4, 5, 7]) FROM lines WHERE t = 1
        UNION ALL SELECT doc_id, sent_id, unnest(['S:' || l_suppkey, 'S:' || l_suppkey, 'P:' || l_partkey]), unnest([1, 3, 7]) FROM lines WHERE t = 2
        UNION ALL SELECT doc_id, sent_id, unnest(['C:' || o_custkey, 'S:' || l_suppkey, 'P:' || l_partkey]), unnest([2, 5, 9]) FROM lines WHERE t = 3
        UNION ALL SELECT doc_id, 0, unnest(['C:' || o_custkey, 'N:' || n_nationkey, 'C:' || o_custkey]), unnest([1, 3, 7]) FROM heads)"""),
    "toks": (("sents",), r"""SELECT doc_id, sent_id, unnest(range(1, len(l) + 1)) AS tok_id, unnest(l) AS form FROM (
        SELECT doc_id, sent_id, regexp_extract_all(text, '[\p{L}\p{N}#_]+|[^\s\p{L}\p{N}#_]') AS l FROM sents)"""),
    "based": (("toks",), rf"""SELECT *, CASE WHEN lower(form) IN {_in(lex.DETERMINERS)} THEN 'D' WHEN lower(form) IN {_in(lex.PRONOUNS)} THEN 'P' WHEN lower(form) IN {_in(lex.RELATIVES)} THEN 'R'
        WHEN lower(form) IN {_in(lex.FUNCTION_WORDS)} OR NOT regexp_matches(form, '^[\p{{L}}\p{{N}}#_]') THEN 'F' ELSE 'N' END AS base FROM toks"""),
    "classed": (("based",), """SELECT doc_id, sent_id, tok_id, form, CASE WHEN base = 'R' AND coalesce(bef, 'F') <> 'N' THEN 'F' ELSE base END AS cls, coalesce(bef, 'F') AS bef
        FROM (SELECT *, lag(base) OVER (PARTITION BY doc_id, sent_id ORDER BY tok_id) AS bef FROM based)"""),
    "runs": (("classed",), """SELECT *, sum(CASE WHEN cls <> 'N' OR bef <> 'N' THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id, sent_id ORDER BY tok_id ROWS UNBOUNDED PRECEDING) AS island
        FROM classed WHERE cls IN ('N', 'P', 'R')"""),
    "chunks": (("runs",), f"""SELECT doc_id, sent_id * {BASE} + end_tok AS mention_id, sent_id, first_tok - CASE WHEN led THEN 1 ELSE 0 END AS start_tok, end_tok, text, lower(text) AS norm_text,
        lower(list_last(forms)) AS head, lower(array_to_string(forms[1:len(forms) - 1], ' ')) AS mods,
        CASE WHEN cls = 'P' THEN 'pronoun' WHEN cls = 'R' THEN 'relative' WHEN NOT led AND regexp_matches(text, '^[A-Z]') THEN 'name' ELSE 'nominal' END AS m_type, led FROM (
        SELECT doc_id, sent_id, min(tok_id) AS first_tok, max(tok_id) AS end_tok, list(form ORDER BY tok_id) AS forms, string_agg(form, ' ' ORDER BY tok_id) AS text, min(cls) AS cls,
        min(cls) = 'N' AND arg_min(bef, tok_id) = 'D' AS led FROM runs GROUP BY doc_id, sent_id, island)"""),
    "ments": (("chunks",), f"""SELECT *, CASE WHEN org THEN 'ORG' WHEN place THEN 'LOC' WHEN thing THEN 'OBJ' END AS e_type,
        CASE WHEN m_type = 'pronoun' THEN {_PRON(0)} WHEN sem_class IS NOT NULL THEN 'neuter' END AS gender,
        CASE WHEN m_type = 'pronoun' THEN {_PRON(1)} WHEN regexp_matches(head, '[a-z]s$') THEN 'plural' ELSE 'singular' END AS number FROM (
        SELECT *, CASE WHEN m_type = 'pronoun' THEN {_PRON(2)} WHEN org THEN 'org' WHEN place THEN 'place' WHEN thing THEN 'thing' END AS sem_class FROM (
        SELECT *, regexp_matches(norm_text, '^(customer|supplier)') OR head = 'buyer' AS org, regexp_matches(norm_text, '^(nation|region)_') AS place, head IN {_in(lex.THING_HEADS)} AS thing FROM chunks))"""),
    "words": (("ments",), "SELECT *, unnest(string_split(norm_text, ' ')) AS token FROM ments WHERE norm_text <> ''"),
    "hits": (("ments", "toks"), f"""SELECT DISTINCT doc_id, mention_id, CASE WHEN end_tok BETWEEN v - 2 AND v - 1 THEN 'before' ELSE 'after' END AS side FROM ments
        JOIN (SELECT doc_id, sent_id, tok_id AS v FROM toks WHERE lower(form) IN {_in(lex.SPEECH)}) USING (doc_id, sent_id) WHERE end_tok BETWEEN v - 2 AND v - 1 OR start_tok BETWEEN v + 1 AND v + 2"""),
    "prevs": (("ments",), """SELECT doc_id, sent_id, mention_id, start_tok, end_tok, led, m_type, lag(mention_id) OVER o AS p1, lag(end_tok) OVER o AS p1_end, lag(start_tok) OVER o AS p1_start,
        lag(mention_id, 2) OVER o AS p2, lag(end_tok, 2) OVER o AS p2_end FROM ments WINDOW o AS (PARTITION BY doc_id, sent_id ORDER BY start_tok, end_tok)"""),
    "mclass": (("ments",), f"""SELECT doc_id, head, mention_id, list_filter([{', '.join(f"CASE WHEN list_contains(string_split(mods, ' '), '{w}') THEN '{c}:{w}' END" for w, c in lex.CONTRASTS.items())}], lambda x: x IS NOT NULL) AS cl
        FROM ments WHERE m_type IN ('name', 'nominal')"""),
    "book": ((), """SELECT l_suppkey AS doc_id, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_orderkey, l_linenumber, l_partkey, l_extendedprice) AS mention_id, p_name, p_brand, p_type, p_size, 'P:' || l_partkey AS entity_id
        FROM lineitem JOIN part ON l_partkey = p_partkey"""),
}


def _keyed(etype: str, source: str, key: str, where: str = "true") -> str:
    return f"""SELECT doc_id, '{etype}' AS etype, list(mention_id ORDER BY mention_id) AS members FROM (SELECT DISTINCT doc_id, mention_id, {key} FROM {source} WHERE {where}) GROUP BY doc_id, {", ".join(x.split(" AS ")[1] for x in key.split(", ") )} HAVING count(*) >= 2"""


_NONPRON = "m_type IN ('name', 'nominal')"
_ALIAS = r"regexp_extract(norm_text, '^([a-z]+)[#_ ]0*([0-9]+)$', 1) || ' ' || regexp_extract(norm_text, '^([a-z]+)[#_ ]0*([0-9]+)$', 2)"


def _pairs(etype: str, body: str) -> str:
    return f"SELECT doc_id, '{etype}' AS etype, a, b, CAST(abs(b // {BASE} - a // {BASE}) AS BIGINT) AS dist FROM ({body})"


#: Feature name to (CTEs, SQL); mergeable ones give members, pairwise ones a, b, dist.
FEATURES: dict[str, tuple[tuple[str, ...], str]] = {
    "str_match_nonpron": (("ments",), _keyed("str_match_nonpron", "ments", "norm_text AS k", f"{_NONPRON} AND norm_text <> ''")),
    "str_match_typed": (("ments",), _keyed("str_match_typed", "ments", "norm_text AS k1, e_type AS k2", f"{_NONPRON} AND norm_text <> '' AND e_type IS NOT NULL")),
    "str_match_pron": (("ments",), _keyed("str_match_pron", "ments", "norm_text AS k", "m_type = 'pronoun'")),
    "alias": (("ments",), _keyed("alias", f"(SELECT doc_id, mention_id, {_ALIAS} AS k0 FROM ments WHERE m_type = 'name' AND regexp_matches(norm_text, '^([a-z]+)[#_ ]0*([0-9]+)$'))", "k0 AS k")),
    "synonym": (("ments",), _keyed("synonym", f"(SELECT doc_id, mention_id, {_case('head', lex.SYNSETS)} AS k0 FROM ments WHERE {_NONPRON})", "k0 AS k", "k0 IS NOT NULL")),
    "all_speak": (("hits",), _keyed("all_speak", "hits", "side AS k")),
    "agreement": (("ments",), _keyed("agreement", "ments", "gender AS k1, number AS k2, sem_class AS k3", "gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL")),
    "partial_match": (("words",), _keyed("partial_match", "words", "token AS k", f"{_NONPRON} AND token NOT IN {_in(lex.STOP_WORDS)}")),
    "pron_agree": (("ments",), _keyed("pron_agree", "ments", "gender AS k1, number AS k2", "m_type = 'pronoun' AND gender IS NOT NULL AND number IS NOT NULL")),
    "apposition": (("prevs", "toks"), _pairs("apposition", """SELECT doc_id, CASE WHEN EXISTS (SELECT 1 FROM toks o WHERE o.doc_id = n.doc_id AND o.sent_id = n.sent_id AND lower(o.form) = 'of' AND o.tok_id + 1 = n.p1_start) AND p2_end = p1_start - 2 THEN p2 ELSE p1 END AS a, mention_id AS b
        FROM prevs n WHERE led AND p1_end = start_tok - 2 AND EXISTS (SELECT 1 FROM toks c WHERE c.doc_id = n.doc_id AND c.sent_id = n.sent_id AND c.form = ',' AND c.tok_id = n.start_tok - 1)
        AND EXISTS (SELECT 1 FROM toks c WHERE c.doc_id = n.doc_id AND c.sent_id = n.sent_id AND c.form = ',' AND c.tok_id = n.end_tok + 1)""")),
    "relative_pronoun": (("prevs",), _pairs("relative_pronoun", "SELECT doc_id, p1 AS a, mention_id AS b FROM prevs WHERE m_type = 'relative' AND p1_end = start_tok - 1")),
    "head_mod_match": (("mclass",), _pairs("head_mod_match", """SELECT x.doc_id, x.mention_id AS a, y.mention_id AS b FROM mclass x JOIN mclass y ON x.doc_id = y.doc_id AND x.head = y.head AND x.mention_id < y.mention_id
        WHERE len(list_filter(x.cl, lambda p: len(list_filter(y.cl, lambda q: split_part(p, ':', 1) = split_part(q, ':', 1) AND p <> q)) > 0)) = 0""")),
    "substring": (("ments",), _pairs("substring", f"""SELECT DISTINCT s.doc_id, least(s.mention_id, l.mention_id) AS a, greatest(s.mention_id, l.mention_id) AS b FROM ments s JOIN ments l ON s.doc_id = l.doc_id AND s.mention_id <> l.mention_id
        WHERE s.{_NONPRON} AND l.{_NONPRON} AND s.norm_text <> l.norm_text AND contains(' ' || l.norm_text || ' ', ' ' || s.norm_text || ' ')""")),
    "dist_agree": (("ments",), _pairs("dist_agree", """SELECT doc_id, unnest([lag(mention_id, 1) OVER o, lag(mention_id, 2) OVER o, lag(mention_id, 3) OVER o]) AS a, mention_id AS b FROM ments
        WHERE gender IS NOT NULL AND number IS NOT NULL AND sem_class IS NOT NULL WINDOW o AS (PARTITION BY doc_id, gender, number, sem_class ORDER BY mention_id)""") + " WHERE a IS NOT NULL"),
}
MERGEABLE = ("str_match_nonpron", "str_match_typed", "str_match_pron", "alias", "synonym", "all_speak", "agreement", "partial_match", "pron_agree")


def with_ctes(needs: tuple[str, ...], sql: str, **more: str) -> str:
    """WITH clause of the named CTEs in order of need, then ``more``, then ``sql``."""
    order: list[str] = []

    def add(name: str) -> None:
        if name not in order:
            for x in CTES[name][0]:
                add(x)
            order.append(name)

    for n in needs:
        add(n)
    parts = [f"{n} AS MATERIALIZED ({CTES[n][1]})" for n in order] + [f"{k} AS MATERIALIZED ({v})" for k, v in more.items()]
    return ("WITH " + ",\n".join(parts) + "\n" if parts else "") + sql


def feature_sql(name: str) -> str:
    needs, sql = FEATURES[name]
    if name in MERGEABLE:
        return with_ctes(needs, f"SELECT doc_id, etype, array_to_string(members, ',') AS members FROM ({sql})")
    return with_ctes(needs, f"SELECT doc_id, a, b, dist FROM ({sql})")


def edges_sql(names) -> tuple[tuple[str, ...], str]:
    """All instances with members and damping factor, as SQL."""
    needs, parts = [], []
    for n in names:
        need, sql = FEATURES[n]
        needs += need
        parts.append(f"SELECT doc_id, etype, members, 1.0::DOUBLE AS factor FROM ({sql})" if n in MERGEABLE else f"SELECT doc_id, etype, [a, b] AS members, 1.0::DOUBLE / (1 + dist) AS factor FROM ({sql})")
    return tuple(needs), " UNION ALL ".join(parts)


def weights_sql(mode: str, edges: str = "edges", key: str = "keys", twins: str = "LEFT JOIN", prior: tuple[float, float] = (0, 0)) -> str:
    hit, of = {"all": ("sum(CASE WHEN most = card THEN 1 ELSE 0 END)", "count(*)"), "pair": ("sum(hits)", "sum(card * (card - 1) / 2)"), "mean": ("sum(hits / (card * (card - 1) / 2))", "count(*)")}[mode]
    return f"""SELECT etype, ({hit} + {prior[0]})::DOUBLE / ({of} + {prior[1]}) AS weight, count(*) AS support FROM (
        SELECT doc_id, etype, members, sum(n) AS card, max(n) AS most, sum(n * (n - 1) / 2) AS hits FROM (
        SELECT i.doc_id, etype, members, coalesce(entity_id, 'x#' || i.mention_id) AS g, count(*) AS n FROM (SELECT doc_id, etype, members, unnest(members) AS mention_id FROM {edges}) i
        {twins} {key} k ON i.doc_id = k.doc_id AND i.mention_id = k.mention_id GROUP BY ALL) GROUP BY ALL) WHERE card >= 2 GROUP BY etype"""


def ledger_edges_sql(keys: dict[str, tuple[str, ...]]) -> str:
    return " UNION ALL ".join(f"SELECT doc_id, '{n}' AS etype, list(mention_id ORDER BY mention_id) AS members FROM book GROUP BY doc_id, {', '.join(c)} HAVING count(*) >= 2" for n, c in keys.items())


def ledger_weighed(keys: dict[str, tuple[str, ...]], sql: str) -> str:
    """``sql`` over inc (doc_id, edge_id, etype, w, card, mention_id) of the ledger with pair weights learned on all of it."""
    return with_ctes(("book",), sql, edges=ledger_edges_sql(keys), keys="SELECT doc_id, mention_id, entity_id FROM book", weights=weights_sql("pair"),
                     wedges="SELECT doc_id, etype, members, weight AS w FROM edges JOIN weights USING (etype) WHERE weight > 0",
                     inc="SELECT doc_id, etype || '|' || array_to_string(members, ',') AS edge_id, etype, w, len(members) AS card, unnest(members) AS mention_id FROM wedges",
                     deg="SELECT doc_id, mention_id, sum(w) AS deg, count(*) AS n_edges FROM inc GROUP BY ALL")
