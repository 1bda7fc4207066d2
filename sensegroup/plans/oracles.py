"""The same results in SQL, put together from named parts; every statement runs alone on the given tables."""

from __future__ import annotations

from ..config import RunConfig, all_configs
from ..operators.corpus import LABELLED


def words(x: str) -> str:
    return rf"regexp_extract_all(lower(coalesce({x}, '')), '\p{{L}}+')"


def plain(x: str) -> str:
    out = f"regexp_replace({x}, '<[^>]*>', ' ', 'g')"
    for entity, sign in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&amp;", "&")):
        out = f"replace({out}, '{entity}', '{sign}')"
    return out


_title = plain("regexp_extract(html, '(?s)<h1>(.*?)</h1>', 1)")
_queries = ", ".join(f"({i}, '{w}')" for i, w in enumerate(LABELLED))

#: Named parts and the parts that each needs.
PARTS: dict[str, tuple[tuple[str, ...], str]] = {
    "art": ((), "SELECT min(doc_id) AS article_id, text, arg_min(lang, doc_id) AS lang FROM documents WHERE text IS NOT NULL GROUP BY text"),
    "total": (("art",), "SELECT count(*) AS n FROM art"),
    "wdf": (("art",), f"SELECT word, count(*) AS df FROM (SELECT DISTINCT article_id, unnest({words('text')}) AS word FROM art) GROUP BY word"),
    "fit": (("wdf", "total"), "SELECT word, df FROM wdf, total WHERE df BETWEEN 2 AND greatest(50, n // 20) AND length(word) >= 4"),
    "heads": (("art",), f"SELECT article_id, lang, unnest({words('split_part(text, chr(10), 1)')}) AS word FROM art"),
    "kb": (("heads", "fit"), "SELECT article_id, article_id AS concept_id, (list(word ORDER BY df DESC, word DESC))[1] AS surface, any_value(lang) AS lang FROM heads JOIN fit USING (word) GROUP BY article_id"),
    "links": (
        ("heads", "kb"),
        """SELECT h.article_id, k.surface, CAST(1 AS BIGINT) AS n,
        (list(k.concept_id ORDER BY CASE WHEN h.article_id = k.concept_id THEN 0 WHEN h.lang = k.lang THEN 1 ELSE 2 END, k.concept_id))[1] AS concept_id
        FROM (SELECT DISTINCT article_id, lang, word FROM heads) h JOIN kb k ON h.word = k.surface GROUP BY h.article_id, k.surface""",
    ),
    "cdf": (("links",), "SELECT concept_id, count(DISTINCT article_id) AS df FROM links GROUP BY concept_id"),
    "idf": (("cdf", "total"), "SELECT concept_id, df, ln(n / df) AS idf FROM cdf, total"),
    "prior": (("links",), "SELECT surface, concept_id, sum(n) / sum(sum(n)) OVER (PARTITION BY surface) AS prior FROM links GROUP BY surface, concept_id"),
    "nb": (
        ("links", "kb"),
        """SELECT k.concept_id, l.concept_id AS neighbour, CAST(sum(l.n) AS BIGINT) AS n, count(*) OVER (PARTITION BY k.concept_id) AS out_degree
        FROM links l JOIN kb k ON l.article_id = k.article_id WHERE k.concept_id <> l.concept_id GROUP BY k.concept_id, l.concept_id""",
    ),
    "co": (
        ("links",),
        """SELECT a.concept_id AS c1, b.concept_id AS c2, count(*) AS shared FROM (SELECT DISTINCT article_id, concept_id FROM links) a
        JOIN (SELECT DISTINCT article_id, concept_id FROM links) b ON a.article_id = b.article_id AND a.concept_id < b.concept_id GROUP BY ALL""",
    ),
    "pg": ((), rf"SELECT page_id, url, regexp_extract(url, '//[^/]+/(\w+)/', 1) AS lang, CAST(regexp_extract(url, '//[^/]+/\w+/(\d+)', 1) AS BIGINT) AS doc_id, {plain("regexp_extract(html, '(?s)<article>(.*)</article>', 1)")} AS text FROM pages"),
    "titles": ((), f"SELECT page_id, url, {_title} AS title FROM pages"),
    "img": (
        ("titles",),
        rf"""SELECT page_id, CAST(0 AS INTEGER) AS image_no, regexp_extract(url, '^(\w+://[^/]+)', 1) || '/media/' || array_to_string(list_slice({words("title")}, 1, 4), '-')
        || '-' || substr(md5(url), 1, 8) || '.jpg' AS src, array_to_string(list_slice({words("title")}, 1, 6), ' ') AS alt FROM titles""",
    ),
    "pw": (("pg",), f"SELECT page_id, lang, word, count(*) AS hits FROM (SELECT page_id, lang, unnest({words('text')}) AS word FROM pg) GROUP BY ALL"),
    "q": ((), f"SELECT CAST(i AS BIGINT) AS query_id, w AS query FROM (VALUES {_queries}) AS t(i, w)"),
    "res": (
        ("pw", "q"),
        "SELECT * FROM (SELECT query_id, query, page_id, hits, CAST(row_number() OVER (PARTITION BY query_id ORDER BY hits DESC, page_id) AS INTEGER) AS rank FROM pw JOIN q ON word = query) WHERE rank <= 100",
    ),
    "men": (
        ("pg", "kb"),
        f"""SELECT item_id, CAST(pos AS INTEGER) AS pos, word AS surface FROM (SELECT page_id AS item_id, unnest(ws) AS word, unnest(range(len(ws))) AS pos
        FROM (SELECT page_id, {words("text")} AS ws FROM pg)) WHERE word IN (SELECT surface FROM kb)""",
    ),
    "best": (
        ("kb", "prior"),
        "SELECT k.surface, (list(k.concept_id ORDER BY coalesce(p.prior, 0) DESC, k.concept_id))[1] AS concept_id FROM kb k LEFT JOIN prior p ON k.surface = p.surface AND k.concept_id = p.concept_id GROUP BY k.surface",
    ),
    "linked": (("men", "best"), "SELECT item_id, pos, surface, concept_id FROM men JOIN best USING (surface)"),
    "cf": (("linked",), "SELECT item_id, concept_id, CAST(count(*) AS DOUBLE) AS cf FROM linked GROUP BY ALL"),
    "vec": (("cf", "idf"), "SELECT item_id, concept_id, cf, cf * idf AS weight FROM cf JOIN idf USING (concept_id) WHERE cf * idf > 0"),
    "qvec": (("vec", "res"), "SELECT query_id, item_id, concept_id, weight FROM vec JOIN res ON item_id = page_id"),
    "pairs": (
        ("qvec",),
        """SELECT a.query_id, a.item_id AS i, b.item_id AS j, sum(a.w * b.w) AS sim FROM (SELECT *, weight / sqrt(sum(weight * weight) OVER (PARTITION BY query_id, item_id)) AS w FROM qvec) a
        JOIN (SELECT *, weight / sqrt(sum(weight * weight) OVER (PARTITION BY query_id, item_id)) AS w FROM qvec) b
        ON a.query_id = b.query_id AND a.concept_id = b.concept_id AND a.item_id < b.item_id GROUP BY ALL""",
    ),
    "fam": (("res", "pg"), "SELECT query_id, res.page_id AS item_id, doc_id AS cluster_id FROM res JOIN pg ON res.page_id = pg.page_id"),
    "cells": (("fam", "pg"), "SELECT query_id, cluster_id % 5 AS cluster_id, lang AS label, count(*) AS n FROM fam JOIN pg ON item_id = page_id GROUP BY ALL"),
    "three": (
        ("fam",),
        "SELECT 'families' AS method, * FROM fam UNION ALL SELECT 'fives', query_id, item_id, cluster_id % 5 FROM fam UNION ALL SELECT 'one', query_id, item_id, 0 FROM fam",
    ),
    "mcells": (("three", "pg"), "SELECT method, query_id, cluster_id, lang AS label, count(*) AS n FROM three JOIN pg ON item_id = page_id GROUP BY ALL"),
    "olinks": ((), "SELECT l_orderkey AS article_id, p_name AS surface, l_partkey AS concept_id, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL"),
    "ovec": (
        ("olinks",),
        """SELECT article_id AS item_id, concept_id, CAST(n AS DOUBLE) AS cf, n * ln((SELECT count(DISTINCT article_id) FROM olinks) / df) AS weight
        FROM olinks JOIN (SELECT concept_id, count(DISTINCT article_id) AS df FROM olinks GROUP BY concept_id) USING (concept_id)""",
    ),
    "samples": (
        ("art",),
        f"""SELECT DISTINCT word AS token, 1 AS is_word FROM (SELECT unnest({words("text")}) AS word FROM art) WHERE length(word) >= 4
        UNION ALL SELECT substr(md5('noise' || CAST(i AS VARCHAR)), 1, 8), 0 FROM range(2000) t(i)""",
    ),
    "bigrams": (
        ("samples",),
        """SELECT bigram, ln((w + 1) / (sum(w) OVER () + count(*) OVER ())) - ln((x + 1) / (sum(x) OVER () + count(*) OVER ())) AS log_odds FROM (
        SELECT bigram, sum(is_word) AS w, sum(1 - is_word) AS x FROM (SELECT is_word, unnest([substr('^' || token || '$', CAST(k AS BIGINT), 2) for k in range(1, length(token) + 2)]) AS bigram FROM samples) GROUP BY bigram)""",
    ),
    "pieces": (
        ("img",),
        r"SELECT page_id, regexp_extract_all(regexp_replace(regexp_extract(lower(src), '^[^:]*://[^/]*/([^?#]*)', 1), '\.[a-z0-9]{1,4}$', ''), '[\p{L}0-9]+') AS url_tokens, alt FROM img",
    ),
    "bow": (
        ("pg",),
        f"SELECT page_id AS item_id, word, count(*) AS tf FROM (SELECT page_id, unnest({words('text')}) AS word FROM pg) GROUP BY ALL",
    ),
    "hist": (
        (),
        """SELECT vec_id, [len([x for x in embedding if least(greatest(floor((x::DOUBLE + 0.5) / 1.0 * 8), 0), 7) = b]) for b in range(8)] AS counts FROM embeddings""",
    ),
    "scores": (
        ("mcells",),
        """SELECT method, query_id, 2 * p * i / (p + i) AS f1, CASE WHEN hc + hl > 0 THEN mi / ((hc + hl) / 2) ELSE 1 END AS nmi FROM (
          SELECT method, query_id, sum(m) / sum(s) AS p, -sum(s / t * ln(s / t)) AS hc FROM (
            SELECT method, query_id, cluster_id, max(n) AS m, sum(n) AS s, sum(sum(n)) OVER (PARTITION BY method, query_id) AS t FROM mcells GROUP BY method, query_id, cluster_id) GROUP BY method, query_id)
        JOIN (SELECT method, query_id, sum(m) / sum(s) AS i, -sum(s / t * ln(s / t)) AS hl FROM (
            SELECT method, query_id, label, max(n) AS m, sum(n) AS s, sum(sum(n)) OVER (PARTITION BY method, query_id) AS t FROM mcells GROUP BY method, query_id, label) GROUP BY method, query_id) USING (method, query_id)
        JOIN (SELECT method, query_id, sum(n / t * ln(t * n / (c * l))) AS mi FROM (
            SELECT *, sum(n) OVER (PARTITION BY method, query_id) AS t, sum(n) OVER (PARTITION BY method, query_id, cluster_id) AS c, sum(n) OVER (PARTITION BY method, query_id, label) AS l FROM mcells) GROUP BY method, query_id) USING (method, query_id)""",
    ),
    "table_rows": (("scores",), "SELECT method, query_id, f1, nmi FROM scores UNION ALL SELECT method, NULL, avg(f1), avg(nmi) FROM scores GROUP BY method"),
    "five": (
        ("qvec",),
        "SELECT query_id, item_id, concept_id, weight FROM (SELECT *, row_number() OVER (PARTITION BY query_id, item_id ORDER BY round(weight, 12) DESC, concept_id) AS r FROM qvec) WHERE r <= 5",
    ),
    "rel": (
        ("co", "cdf"),
        "SELECT c1, c2, shared / (a.df + b.df - shared) AS rel FROM co JOIN cdf a ON c1 = a.concept_id JOIN cdf b ON c2 = b.concept_id",
    ),
    "kept": (
        ("pieces", "bigrams"),
        """SELECT token FROM (SELECT token, unnest([substr('^' || token || '$', CAST(k AS BIGINT), 2) for k in range(1, length(token) + 2)]) AS bigram
        FROM (SELECT DISTINCT unnest(url_tokens) AS token FROM pieces) WHERE length(token) > 0) LEFT JOIN bigrams USING (bigram) GROUP BY token HAVING avg(coalesce(log_odds, 0)) > 0""",
    ),
    "tagvec": (
        ("pieces", "kept", "best", "idf", "res"),
        f"""SELECT query_id, page_id AS item_id, concept_id, weight FROM res JOIN (SELECT page_id, concept_id, count(*) * any_value(idf) AS weight FROM (
          SELECT page_id, unnest({words("token")}) AS word FROM (SELECT page_id, unnest(url_tokens) AS token FROM pieces) WHERE token IN (SELECT token FROM kept)
          UNION ALL SELECT page_id, unnest({words("alt")}) FROM pieces) JOIN best ON word = surface JOIN idf USING (concept_id) GROUP BY page_id, concept_id) USING (page_id) WHERE weight > 0""",
    ),
    "qitem": (("res",), "SELECT query_id, page_id AS item_id FROM res"),
    "qbow": (
        ("bow", "qitem"),
        """SELECT * FROM (SELECT query_id, item_id, word AS concept_id, tf * ln((sum(CASE WHEN first THEN 1 ELSE 0 END) OVER (PARTITION BY query_id)) / count(*) OVER (PARTITION BY query_id, word)) AS weight
        FROM (SELECT q.query_id, q.item_id, b.word, b.tf, row_number() OVER (PARTITION BY q.query_id, q.item_id) = 1 AS first FROM qitem q LEFT JOIN bow b ON q.item_id = b.item_id)) WHERE weight > 0""",
    ),
    "seen": (
        ("qitem",),
        "SELECT query_id, item_id, generate_subscripts(embedding, 1) - 1 AS concept_id, unnest(embedding)::DOUBLE AS weight FROM qitem JOIN embeddings ON vec_id = item_id % (SELECT count(*) FROM embeddings)",
    ),
    "ev": ((), "SELECT *, epoch_us(ts) AS us FROM events"),
}


def statement(body: str, *parts: str, recursive: str | list[str] = "") -> str:
    """The body after WITH clauses for the parts and all they need, and further ones."""
    order: list[str] = []

    def add(name: str) -> None:
        for need in PARTS[name][0]:
            add(need)
        if name not in order:
            order.append(name)

    for p in parts:
        add(p)
    ctes = [f"{p} AS MATERIALIZED ({PARTS[p][1]})" for p in order] + ([recursive] if isinstance(recursive, str) and recursive else [*recursive])
    return (f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(ctes) + "\n" if ctes else "") + body


def agglomeration(name: str, pairs: str, items: str, threshold: float, linkage: str) -> list[str]:
    """Recursive parts ``name_log`` (every state, with its best pair) and ``name`` (query_id, item_id, cluster_id): one merge a step.

    ``pairs`` has query_id, i < j, sim of all pairs of items with a vector
    (0 included); for profiles the plain products, i = j included.
    """
    own = "JOIN {0}_log x ON x.query_id = s.query_id AND x.step = s.step AND x.kind = 0 AND x.a = s.a AND x.b = s.a JOIN {0}_log y ON y.query_id = s.query_id AND y.step = s.step AND y.kind = 0 AND y.a = s.b AND y.b = s.b"
    value = {
        "single": "s.high", "complete": "s.low", "average": "round(s.total / s.n, 12)",
        "profile": "round(s.total / nullif(sqrt(x.total) * sqrt(y.total), 0), 12)",
    }[linkage]
    selves = own.format(name) if linkage == "profile" else ""
    log = f"""{name}_log(step, kind, query_id, a, b, total, n, low, high) AS (
      SELECT 0, 0, query_id, i, j, sim::DOUBLE, 1::BIGINT, sim::DOUBLE, sim::DOUBLE FROM ({pairs})
      UNION ALL SELECT 0, 1, query_id, item_id, item_id, 0, 0, 0, 0 FROM ({items})
      UNION ALL
      SELECT step + 1, kind, query_id, CASE WHEN kind = 0 THEN least(x, y) ELSE x END, CASE WHEN kind = 0 THEN greatest(x, y) ELSE b END,
        sum(CASE WHEN kind = 0 AND x = y AND a <> b THEN 2 * total ELSE total END), sum(n)::BIGINT, min(low), max(high)
      FROM (SELECT s.*, CASE WHEN s.a = m.b THEN m.a ELSE s.a END AS x, CASE WHEN s.b = m.b THEN m.a ELSE s.b END AS y
        FROM {name}_log s JOIN (
          SELECT query_id, a, b FROM (SELECT s.query_id, s.a, s.b, {value} AS v FROM {name}_log s {selves} WHERE s.kind = 0 AND s.a < s.b)
          WHERE v >= {threshold}::DOUBLE AND v > 0 QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY v DESC, a, b) = 1) m ON s.query_id = m.query_id)
      WHERE kind = 1 OR x <> y OR {str(linkage == "profile").lower()}
      GROUP BY 1, 2, 3, 4, 5)"""
    done = f"{name} AS MATERIALIZED (SELECT query_id, b AS item_id, a AS cluster_id FROM {name}_log WHERE kind = 1 QUALIFY step = max(step) OVER (PARTITION BY query_id))"
    return [log, done]


def all_pairs(vectors: str, raw: bool = False) -> str:
    """Cosines (or plain products, with an item's own) of all pairs of items that have a vector: query_id, i, j, sim."""
    unit = "weight" if raw else "weight / sqrt(sum(weight * weight) OVER (PARTITION BY query_id, item_id))"
    rows, less = f"(SELECT query_id, item_id, concept_id, {unit} AS w FROM {vectors})", "<=" if raw else "<"
    ends = f"(SELECT DISTINCT query_id, item_id FROM {vectors})"
    return f"""SELECT p.query_id, p.i, p.j, round(coalesce(sum(c.part), 0), {15 if raw else 12}) AS sim
      FROM (SELECT a.query_id, a.item_id AS i, b.item_id AS j FROM {ends} a JOIN {ends} b ON a.query_id = b.query_id AND a.item_id {less} b.item_id) p
      LEFT JOIN (SELECT a.query_id, a.item_id AS i, b.item_id AS j, a.w * b.w AS part FROM {rows} a JOIN {rows} b
        ON a.query_id = b.query_id AND a.concept_id = b.concept_id AND a.item_id {less} b.item_id) c USING (query_id, i, j) GROUP BY p.query_id, p.i, p.j"""


def groups(name: str, vectors: str, items: str, threshold: float, linkage: str) -> list[str]:
    """Parts for the agglomeration of sparse vectors; the last one is called ``name``."""
    pairs = f"{name}_pairs AS MATERIALIZED ({all_pairs(vectors, linkage == 'profile')})"
    return [pairs, *agglomeration(name, f"SELECT * FROM {name}_pairs", f"SELECT DISTINCT query_id, item_id FROM {items}", threshold, linkage)]


def next_stage(name: str, before: str, vectors: str, threshold: float, top: int | None = None) -> list[str]:
    """Parts that merge the clusters of ``before`` by profile linkage, over sums of their items' vectors or over what their ``top`` concepts link to."""
    sums = f"{name}_sums AS MATERIALIZED (SELECT b.query_id, b.cluster_id AS item_id, v.concept_id, sum(v.weight) AS weight FROM {before} b JOIN {vectors} v ON b.query_id = v.query_id AND b.item_id = v.item_id GROUP BY ALL)"
    used, more = f"{name}_sums", []
    if top:
        used = f"{name}_wide"
        more = [f"""{used} AS MATERIALIZED (SELECT * FROM (SELECT t.query_id, t.item_id, coalesce(nb.neighbour, t.concept_id) AS concept_id, sum(CASE WHEN nb.neighbour IS NULL THEN t.weight ELSE t.weight / nb.out_degree END) AS weight
          FROM (SELECT * FROM {name}_sums QUALIFY row_number() OVER (PARTITION BY query_id, item_id ORDER BY round(weight, 12) DESC, concept_id) <= {top}) t LEFT JOIN nb ON t.concept_id = nb.concept_id GROUP BY ALL) WHERE weight > 0)"""]
    ends = f"{name}_ends AS MATERIALIZED (SELECT DISTINCT query_id, cluster_id AS item_id FROM {before})"
    whole = f"{name} AS MATERIALIZED (SELECT b.query_id, b.item_id, g.cluster_id FROM {before} b JOIN {name}_groups g ON b.query_id = g.query_id AND b.cluster_id = g.item_id)"
    return [sums, *more, ends, *groups(f"{name}_groups", used, f"{name}_ends", threshold, "profile"), whole]


def panel(source: str) -> str:
    """f1 and nmi of (method, query_id, item_id, cluster_id) against the pages' languages, and the methods' means (query null)."""
    cells, scores = "panel_cells", PARTS["scores"][1].replace("mcells", "panel_cells")
    return f"""{cells} AS MATERIALIZED (SELECT method, query_id, cluster_id, lang AS label, count(*) AS n FROM {source} JOIN pg ON item_id = page_id GROUP BY ALL),
    panel_scores AS MATERIALIZED ({scores}),
    panel AS MATERIALIZED (SELECT method, query_id, f1, nmi FROM panel_scores UNION ALL SELECT method, NULL, avg(f1), avg(nmi) FROM panel_scores GROUP BY method)"""


def exemplars(name: str, vectors: str, items: str, damping: float, most: int, settled: int, least: float = -1) -> list[str]:
    """Parts for affinity propagation at the median preference, by one round of messages a step; ``name`` has query_id, item_id, cluster_id, exemplar, converged.

    Pairs whose similarity is not above ``least`` send no messages.
    """
    new_r = f"{damping} * r + {1 - damping} * (s - CASE WHEN place = 1 THEN coalesce(second, -1e300) ELSE first END)"
    new_a = f"{damping} * a + {1 - damping} * CASE WHEN i = k THEN offer ELSE least(offer, 0) END"
    return [
        f"{name}_pairs AS MATERIALIZED ({all_pairs(vectors)})",
        f"{name}_nth AS MATERIALIZED (SELECT query_id, item_id, row_number() OVER (PARTITION BY query_id ORDER BY item_id) - 1 AS nth FROM (SELECT DISTINCT query_id, item_id FROM {vectors}))",
        f"""{name}_s AS MATERIALIZED (SELECT e.query_id, i, k, s - 1e-9::DOUBLE * (x.nth + y.nth * 0.5::DOUBLE) AS s FROM (
          SELECT query_id, i, j AS k, sim AS s FROM {name}_pairs WHERE sim > {least} UNION ALL SELECT query_id, j, i, sim FROM {name}_pairs WHERE sim > {least}
          UNION ALL SELECT query_id, item_id, item_id, median FROM {name}_nth JOIN (SELECT query_id, median(sim) AS median FROM {name}_pairs GROUP BY query_id) USING (query_id)) e
          JOIN {name}_nth x ON x.query_id = e.query_id AND x.item_id = i JOIN {name}_nth y ON y.query_id = e.query_id AND y.item_id = k)""",
        f"""{name}_log(turn, query_id, i, k, s, r, a, chosen, stable, done) AS (
          SELECT 0, query_id, i, k, s, 0.0::DOUBLE, 0.0::DOUBLE, NULL::BOOLEAN, 0::BIGINT, false FROM {name}_s
          UNION ALL
          SELECT turn, query_id, i, k, s, r, a, picked, stable, stable >= {settled} AND coalesce(bool_or(picked) OVER (PARTITION BY query_id), false) FROM (
            SELECT *, CASE WHEN bool_and(coalesce(picked = chosen, i <> k)) OVER (PARTITION BY query_id) THEN held + 1 ELSE 0 END AS stable FROM (
              SELECT turn, query_id, i, k, s, r, {new_a} AS a, chosen, held, CASE WHEN i = k THEN {new_a} + r > 0 END AS picked FROM (
                SELECT *, sum(CASE WHEN i = k THEN r ELSE greatest(r, 0) END) OVER (PARTITION BY query_id, k) - CASE WHEN i = k THEN r ELSE greatest(r, 0) END AS offer FROM (
                  SELECT turn + 1 AS turn, query_id, i, k, s, {new_r} AS r, a, chosen, stable AS held FROM (
                    SELECT *, row_number() OVER o AS place, first_value(a + s) OVER o AS first, nth_value(a + s, 2) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second
                    FROM {name}_log WHERE NOT done AND turn < {most} WINDOW o AS (PARTITION BY query_id, i ORDER BY a + s DESC, k)))))))""",
        f"{name}_last AS MATERIALIZED (SELECT * FROM {name}_log QUALIFY turn = max(turn) OVER (PARTITION BY query_id))",
        f"""{name}_at AS MATERIALIZED (SELECT query_id, i AS item_id, k AS exemplar, stable >= {settled} AS converged FROM {name}_last JOIN (SELECT query_id, k FROM {name}_last WHERE chosen) USING (query_id, k)
          QUALIFY row_number() OVER (PARTITION BY query_id, i ORDER BY i = k DESC, s DESC, k) = 1)""",
        f"""{name} AS MATERIALIZED (SELECT query_id, item_id, min(item_id) OVER (PARTITION BY query_id, exemplar) AS cluster_id, exemplar, converged FROM (
          SELECT query_id, item_id, coalesce(exemplar, item_id) AS exemplar, coalesce(converged, l.stable >= {settled}, true) AS converged FROM {items} LEFT JOIN {name}_at USING (query_id, item_id)
          LEFT JOIN (SELECT query_id, i AS item_id, stable FROM {name}_last WHERE i = k) l USING (query_id, item_id)))""",
    ]


def _components(condition: str, extra: str = "") -> str:
    """Least item that each item reaches over pairs that meet the condition."""
    return f"""reach(query_id, item_id, other{extra and ", t"}) AS (
      SELECT query_id, page_id, page_id{extra and ", t"} FROM res {extra}
      UNION SELECT r.query_id, r.item_id, CASE WHEN p.i = r.other THEN p.j ELSE p.i END{extra and ", r.t"} FROM reach r JOIN pairs p
      ON p.query_id = r.query_id AND (p.i = r.other OR p.j = r.other) AND p.sim >= {condition})"""


def _expand(value: str, keep: str = "") -> str:
    body = f"""SELECT query_id, item_id, concept_id, round(sum(weight), 6) AS weight FROM (
      SELECT query_id, item_id, coalesce(nb.neighbour, five.concept_id) AS concept_id, CASE WHEN nb.neighbour IS NULL THEN five.weight ELSE {value} END AS weight
      FROM five LEFT JOIN nb ON five.concept_id = nb.concept_id LEFT JOIN idf ON nb.neighbour = idf.concept_id {keep}) GROUP BY query_id, item_id, concept_id HAVING sum(weight) > 0"""
    return statement(body, "five", "nb", "idf")


_KEEP = "UNION ALL SELECT query_id, item_id, concept_id, weight FROM five WHERE concept_id IN (SELECT concept_id FROM nb)"


def _measure(side: str, what: str) -> str:
    return f"SELECT query_id, {what} FROM (SELECT query_id, {side} AS side, max(n) AS m, sum(n) AS s, sum(sum(n)) OVER (PARTITION BY query_id) AS t FROM cells GROUP BY query_id, {side}) GROUP BY query_id"


_PURITY, _INVERSE = _measure("cluster_id", "sum(m) / sum(s) AS purity"), _measure("label", "sum(m) / sum(s) AS inv_purity")
_HC, _HL = _measure("cluster_id", "abs(sum(s / t * ln(s / t))) AS h_c"), _measure("label", "abs(sum(s / t * ln(s / t))) AS h_l")
_MI = """SELECT query_id, sum(n / t * ln(t * n / (c * l))) + 0.0 AS mi FROM (SELECT *, sum(n) OVER (PARTITION BY query_id) AS t,
  sum(n) OVER (PARTITION BY query_id, cluster_id) AS c, sum(n) OVER (PARTITION BY query_id, label) AS l FROM cells) GROUP BY query_id"""
_STAGES = " UNION ALL ".join(f"SELECT query_id, item_id, {n}::TINYINT AS stage, cluster_id FROM st{n}" for n in (1, 2, 3))
_HOURS = 3600 * 1_000_000


def _windows(size: int, slide: int) -> str:
    k = size // slide
    return f"""SELECT s AS start_us, s + {size * _HOURS} AS end_us, event_type, count(*) AS n, round(sum(value), 4) AS total FROM (
      SELECT event_type, value, unnest([us - us % {slide * _HOURS} - k * {slide * _HOURS} for k in range({k})]) AS s FROM ev) GROUP BY ALL"""


def oracle_sql() -> dict[str, str]:
    s = statement
    cfg = RunConfig()
    stages = [*groups("st1", "tagvec", "qitem", cfg.tag_sim, "average"), *next_stage("st2", "st1", "qvec", cfg.text_sim), *next_stage("st3", "st2", "qvec", cfg.expand_sim, cfg.expand_top_k)]
    two_phase = [*groups("one", "qbow", "qitem", 0.05, "average"), *next_stage("two", "one", "seen", 0.3)]
    every = ("tagvec", "qvec", "qitem", "nb", "qbow", "seen", "pg")
    methods = {"tri_stage": "st3", "bow": "g", "two_phase": "two", "one_list": "(SELECT query_id, item_id, 0 AS cluster_id FROM qitem)"}
    union = " UNION ALL ".join(f"SELECT '{k}' AS method, query_id, item_id, cluster_id FROM {v}" for k, v in methods.items())
    compared = [*stages, *groups("g", "qbow", "qitem", cfg.threshold, "average"), *two_phase, f"compared AS MATERIALIZED ({union})", panel("compared")]
    legal = ", ".join(f"('{c.context}', '{c.representation}', '{c.clusterer}', {str(c.legal).lower()})" for c in all_configs())
    return {
        "kb_titles": s("SELECT article_id, surface, lang FROM kb", "kb"),
        "kb_surfaces": s("SELECT surface, count(DISTINCT concept_id) AS n_senses, array_to_string(list(concept_id ORDER BY concept_id), ',') AS senses FROM kb GROUP BY surface", "kb"),
        "kb_polysemy": s("SELECT surface, count(DISTINCT concept_id) AS n_senses FROM kb GROUP BY surface", "kb"),
        "kb_polysemy_parts": s("SELECT surface, count(DISTINCT concept_id) AS n_senses FROM olinks GROUP BY surface", "olinks"),
        "kb_seed_links": s("SELECT article_id, surface, concept_id FROM links", "links"),
        "kb_completion_round1": s(
            """SELECT article_id, surface, b.c AS concept_id, n FROM (SELECT article_id, surface, any_value(n) AS n,
                 (list({'c': concept_id, 'share': share} ORDER BY share DESC, concept_id))[1] AS b FROM shares GROUP BY article_id, surface) WHERE b.share >= 0.2""",
            "links", "kb", "art",
            recursive=f"""found AS (SELECT article_id, word AS surface, count(*) AS n FROM (SELECT article_id, unnest({words("text")}) AS word FROM art) WHERE word IN (SELECT surface FROM kb) GROUP BY ALL),
            open AS (SELECT * FROM found f WHERE NOT EXISTS (SELECT 1 FROM links l WHERE l.article_id = f.article_id AND l.surface = f.surface)),
            used AS (SELECT k.surface, k.concept_id, coalesce(sum(l.n), 0) AS times FROM kb k LEFT JOIN links l ON k.surface = l.surface AND k.concept_id = l.concept_id GROUP BY ALL),
            smooth AS (SELECT surface, concept_id, (times + 1) / (sum(times) OVER (PARTITION BY surface) + count(*) OVER (PARTITION BY surface)) AS prior FROM used),
            linked1 AS (SELECT DISTINCT article_id, concept_id FROM links),
            tog AS (SELECT DISTINCT a.concept_id, b.concept_id AS other FROM linked1 a JOIN linked1 b ON a.article_id = b.article_id AND a.concept_id <> b.concept_id),
            cand AS (SELECT article_id, surface, concept_id, n, prior FROM open JOIN smooth USING (surface)),
            near AS (SELECT c.article_id, c.surface, c.concept_id, count(*) AS near FROM cand c JOIN linked1 l ON c.article_id = l.article_id JOIN tog t ON t.concept_id = c.concept_id AND t.other = l.concept_id GROUP BY ALL),
            shares AS (SELECT article_id, surface, concept_id, n, round(prior * (1 + coalesce(near, 0)) / sum(prior * (1 + coalesce(near, 0))) OVER (PARTITION BY article_id, surface), 9) AS share
              FROM cand LEFT JOIN near USING (article_id, surface, concept_id))""",
        ),
        "kb_benchmark_titles": s(
            f"""SELECT article_id, (list(word ORDER BY df DESC, word DESC))[1] AS surface FROM (SELECT article_id, unnest({words("split_part(text, chr(10), 1)")}) AS word FROM bart) JOIN (
              SELECT word, df FROM (SELECT word, count(*) AS df FROM (SELECT DISTINCT article_id, unnest({words("text")}) AS word FROM bart) GROUP BY word), (SELECT count(*) AS n FROM bart) WHERE df BETWEEN 2 AND greatest(50, n // 20) AND length(word) >= 4) USING (word) GROUP BY article_id""",
            recursive="bart AS MATERIALIZED (SELECT min(item_id) AS article_id, text FROM benchmark WHERE text IS NOT NULL GROUP BY text)"),
        "kb_concept_df": s("SELECT * FROM cdf", "cdf"),
        "kb_concept_df_orders": s("SELECT concept_id, count(DISTINCT article_id) AS df FROM olinks GROUP BY concept_id", "olinks"),
        "kb_idf": s("SELECT concept_id, df, round(idf, 6) AS idf FROM idf", "idf"),
        "kb_link_prior": s("SELECT surface, concept_id, round(prior, 6) AS prior FROM prior", "prior"),
        "kb_out_links": s("SELECT * FROM nb", "nb"),
        "kb_relatedness": s("SELECT c1, c2, round(shared / (a.df + b.df - shared), 6) AS rel FROM co JOIN cdf a ON c1 = a.concept_id JOIN cdf b ON c2 = b.concept_id", "co", "cdf"),
        "kb_relatedness_distance": s(
            "SELECT c1, c2, round(coalesce(greatest(0.0, 1 - (ln(greatest(a.df, b.df)) - ln(shared)) / nullif(ln(n) - ln(least(a.df, b.df)), 0)), 0.0), 6) AS rel FROM co JOIN cdf a ON c1 = a.concept_id JOIN cdf b ON c2 = b.concept_id, total",
            "co", "cdf", "total",
        ),
        "image_table": s("SELECT * FROM img", "img"),
        "illustrated_pages": s("""SELECT p.page_id, md5(replace(html, '</h1>', '</h1><img src="' || src || '" alt="' || alt || '">')) AS html_md5 FROM pages p JOIN img USING (page_id)""", "img"),
        "ctx_tag_tokens": s(f"SELECT page_id, array_to_string(url_tokens, ' ') AS url_tokens, array_to_string({words('alt')}, ' ') AS alt_tokens FROM pieces", "pieces"),
        "ctx_article_text": s("SELECT page_id, lang, md5(text) AS text_md5 FROM pg", "pg"),
        "ctx_window": s(f"SELECT page_id AS item_id, array_to_string(list_slice({words('text')}, 1, 20), ' ') AS words FROM pg", "pg"),
        "ctx_has_title": s("SELECT DISTINCT page_id AS item_id FROM pw WHERE word IN (SELECT surface FROM kb)", "pw", "kb"),
        "ctx_without_title": s("SELECT page_id AS item_id FROM pages WHERE page_id NOT IN (SELECT page_id FROM pw WHERE word IN (SELECT surface FROM kb))", "pw", "kb"),
        "ctx_union": s("SELECT item_id, array_to_string(list(DISTINCT text ORDER BY text), ' ') AS text FROM (SELECT page_id AS item_id, title AS text FROM titles UNION ALL SELECT page_id, alt FROM img) GROUP BY item_id", "titles", "img"),
        "ambiguous_words": s(
            """SELECT word, n_pages, count(*) AS n_langs FROM (SELECT word, lang, count(*) AS n, CAST(sum(count(*)) OVER (PARTITION BY word) AS BIGINT) AS n_pages FROM pw GROUP BY word, lang)
            WHERE n >= 3 AND n >= 0.10::DOUBLE * n_pages GROUP BY word, n_pages HAVING count(*) >= 2""", "pw"),
        "result_list": s("SELECT query_id, query, page_id, hits, rank FROM res", "res"),
        "copy_families": s("SELECT doc_id, count(*) AS n, min(page_id) AS first_page FROM pg GROUP BY doc_id", "pg"),
        "dedup_pages": "SELECT url, min(page_id) AS page_id FROM pages GROUP BY url",
        "url_bigram_model": s("SELECT bigram, round(log_odds, 6) AS log_odds FROM bigrams", "bigrams"),
        "url_filter_scores": s(
            """SELECT token, round(avg(coalesce(log_odds, 0)), 6) AS score, avg(coalesce(log_odds, 0)) > 0 AS keep FROM (
              SELECT token, unnest([substr('^' || token || '$', CAST(k AS BIGINT), 2) for k in range(1, length(token) + 2)]) AS bigram FROM (SELECT DISTINCT unnest(url_tokens) AS token FROM pieces) WHERE length(token) > 0)
            LEFT JOIN bigrams USING (bigram) GROUP BY token""", "pieces", "bigrams"),
        "mentions_unigram": s("SELECT item_id, pos, surface FROM men", "men"),
        "bag_of_concepts": s("SELECT item_id, concept_id, CAST(count(*) AS DOUBLE) AS cf FROM men JOIN (SELECT surface, min(concept_id) AS concept_id FROM kb GROUP BY surface) USING (surface) GROUP BY ALL", "men", "kb"),
        "bag_of_all_senses": s("SELECT item_id, concept_id, round(sum(part), 6) AS cf FROM men JOIN (SELECT surface, concept_id, 1.0::DOUBLE / count(*) OVER (PARTITION BY surface) AS part FROM kb) USING (surface) GROUP BY item_id, concept_id", "men", "kb"),
        "linked_by_prior": s("SELECT * FROM linked", "linked"),
        "concept_frequency": s("SELECT * FROM cf", "cf"),
        "cf_relative": s("SELECT item_id, concept_id, round(cf / sum(cf) OVER (PARTITION BY item_id), 6) AS cf FROM cf", "cf"),
        "cf_log": s("SELECT item_id, concept_id, round(1 + ln(cf), 6) AS cf FROM cf", "cf"),
        "cf_idf_text": s("SELECT item_id, concept_id, cf, round(weight, 6) AS weight FROM vec", "vec"),
        "cf_idf_orders": s("SELECT item_id, concept_id, cf, round(weight, 6) AS weight FROM ovec WHERE weight > 0", "ovec"),
        "rank_concepts": s("SELECT item_id, CAST(r AS INTEGER) AS rank, concept_id, round(weight, 6) AS weight FROM (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY round(weight, 12) DESC, concept_id) AS r FROM vec) WHERE r <= 10", "vec"),
        "bow_vectors": s("SELECT * FROM (SELECT item_id, word, round(tf * ln((SELECT count(*) FROM pages) / count(*) OVER (PARTITION BY word)), 6) AS weight FROM bow) WHERE weight > 0", "bow"),
        "bow_terms_vectors": s("SELECT * FROM (SELECT item_id, word, round(tf * ln((SELECT count(*) FROM pages) / count(*) OVER (PARTITION BY word)), 6) AS weight FROM bow WHERE word IN (SELECT surface FROM kb)) WHERE weight > 0", "bow", "kb"),
        "cosine_text_pairs": s("SELECT query_id, i, j, round(sim, 6) AS sim FROM pairs WHERE sim >= 0.05::DOUBLE", "pairs"),
        "cosine_pruned": s("SELECT query_id, i, j, round(sim, 6) AS sim FROM pairs WHERE sim >= 0.05::DOUBLE", "pairs"),
        "cosine_orders_in_customer": s(
            """SELECT a.o_custkey AS query_id, a.item_id AS i, b.item_id AS j, round(sum(a.w * b.w), 6) AS sim FROM unit a JOIN unit b ON a.o_custkey = b.o_custkey AND a.concept_id = b.concept_id AND a.item_id < b.item_id
            GROUP BY a.o_custkey, a.item_id, b.item_id HAVING sum(a.w * b.w) > 0""", "ovec",
            recursive="unit AS (SELECT o_custkey, item_id, concept_id, weight / sqrt(sum(weight * weight) OVER (PARTITION BY item_id)) AS w FROM ovec JOIN orders ON item_id = o_orderkey WHERE weight > 0)"),
        "cosine_dense": """WITH RECURSIVE near AS (SELECT a.vec_id AS i, b.vec_id AS j, list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS sim FROM embeddings a JOIN embeddings b ON a.vec_id % 25 = b.vec_id % 25 AND a.vec_id <> b.vec_id),
            reach AS (SELECT vec_id AS item_id, vec_id AS other FROM embeddings WHERE vec_id IS NOT NULL UNION SELECT item_id, j FROM reach JOIN near ON other = i WHERE round(sim, 12) >= 0.3::DOUBLE),
            best AS (SELECT i, j, sim FROM near QUALIFY row_number() OVER (PARTITION BY i ORDER BY round(sim, 9) DESC, j) = 1)
            SELECT item_id % 25 AS query_id, item_id, min(other) AS cluster_id, (SELECT count(*) FROM near WHERE i = item_id AND round(sim, 12) >= 0.3::DOUBLE) AS n_links, any_value(best.j) AS nearest, round(any_value(best.sim), 6) AS sim
            FROM reach LEFT JOIN best ON item_id = best.i GROUP BY item_id""",
        "components_at_threshold": s("SELECT query_id, item_id, min(other) AS cluster_id FROM reach GROUP BY ALL", "res", "pairs", recursive=_components("0.1::DOUBLE")),
        "hac_single": s("SELECT query_id, item_id, min(other) AS cluster_id FROM reach GROUP BY ALL", "res", "pairs", recursive=_components("0.1::DOUBLE")),
        "affinity": s("SELECT * FROM g", "qvec", "qitem", recursive=exemplars("g", "qvec", "qitem", cfg.damping, cfg.max_iter, 15)),
        "affinity_rounds": s("SELECT * FROM g", "qvec", "qitem", recursive=exemplars("g", "qvec", "qitem", cfg.damping, cfg.max_iter, 15, 0)),
        "hac_complete": s("SELECT * FROM g", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.1, "complete")),
        "hac_average": s("SELECT * FROM g", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.1, "average")),
        "hac_rounds": s("SELECT * FROM g", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.1, "average")),
        "hac_profile": s("SELECT * FROM g", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.1, "profile")),
        "dendrogram": s(
            """SELECT query_id, CAST(step AS INTEGER) AS step, a, b, round(v, 6) AS height FROM (SELECT *, round(total / n, 12) AS v FROM g_log WHERE kind = 0) WHERE v > 0
            QUALIFY row_number() OVER (PARTITION BY query_id, step ORDER BY v DESC, a, b) = 1""", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.0, "average")),
        "visual_clusters": s(
            "SELECT * FROM g", recursive=["seen_all AS (SELECT vec_id % 25 AS query_id, vec_id AS item_id, embedding::DOUBLE[] AS v FROM embeddings)",
            *agglomeration("g", "SELECT a.query_id, a.item_id AS i, b.item_id AS j, round(list_cosine_similarity(a.v, b.v), 12) AS sim FROM seen_all a JOIN seen_all b ON a.query_id = b.query_id AND a.item_id < b.item_id", "SELECT query_id, item_id FROM seen_all", 0.3, "average")]),
        "linked_by_context": s(
            """SELECT item_id, pos, surface, concept_id FROM men JOIN (SELECT item_id, surface, concept_id FROM (
              SELECT f.item_id, f.surface, k.concept_id, round((coalesce(any_value(p.prior), 0) + 1e-6::DOUBLE) * (1 + coalesce(sum(r.rel), 0)), 12) AS value
              FROM (SELECT DISTINCT item_id, surface FROM men) f JOIN kb k ON f.surface = k.surface LEFT JOIN prior p ON p.surface = k.surface AND p.concept_id = k.concept_id
              LEFT JOIN sure s ON s.item_id = f.item_id LEFT JOIN (SELECT c1, c2, rel FROM rel UNION ALL SELECT c2, c1, rel FROM rel) r ON r.c1 = s.anchor AND r.c2 = k.concept_id GROUP BY ALL)
              QUALIFY row_number() OVER (PARTITION BY item_id, surface ORDER BY value DESC, concept_id) = 1) USING (item_id, surface)""",
            "men", "kb", "prior", "rel", recursive="sure AS MATERIALIZED (SELECT DISTINCT item_id, anchor FROM men JOIN (SELECT surface, min(concept_id) AS anchor FROM kb GROUP BY surface HAVING count(DISTINCT concept_id) = 1) USING (surface))"),
        "tri_stage_pages": s(f"{_STAGES}", "tagvec", "qvec", "qitem", "nb", recursive=stages),
        "bow_groups": s("SELECT * FROM g", "qbow", "qitem", recursive=groups("g", "qbow", "qitem", cfg.threshold, "average")),
        "two_phase_pages": s("SELECT * FROM two", "qbow", "qitem", "seen", recursive=two_phase),
        "table_pages": s("SELECT method, query_id, round(f1, 6) AS f1, round(nmi, 6) AS nmi FROM panel", *every, recursive=compared),
        "winners_pages": s("SELECT query_id, method, round(f1, 6) AS score FROM panel WHERE query_id IS NOT NULL QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY round(f1, 9) DESC, method) = 1", *every, recursive=compared),
        "gains_pages": s("SELECT m.method, round(m.f1 - b.f1, 6) AS f1_gain, round(m.nmi - b.nmi, 6) AS nmi_gain FROM panel m, panel b WHERE m.query_id IS NULL AND b.query_id IS NULL AND b.method = 'bow'", *every, recursive=compared),
        "largest_pages": s(
            """SELECT g.query_id, CAST(g.section AS INTEGER) AS section, g.cluster_id, g.size, t.majority, CAST(count(*) FILTER (p.lang <> t.majority) AS BIGINT) AS misplaced FROM three_ t_
            JOIN (SELECT query_id, cluster_id, count(*) AS size, row_number() OVER (PARTITION BY query_id ORDER BY count(*) DESC, cluster_id) AS section FROM three_ GROUP BY query_id, cluster_id) g ON t_.query_id = g.query_id AND t_.cluster_id = g.cluster_id AND g.section <= 2
            JOIN pg p ON p.page_id = t_.item_id
            JOIN (SELECT query_id, cluster_id, (list(lang ORDER BY n DESC, lang))[1] AS majority FROM (SELECT query_id, cluster_id, lang, count(*) AS n FROM three_ JOIN pg ON item_id = page_id GROUP BY ALL) GROUP BY ALL) t ON t.query_id = g.query_id AND t.cluster_id = g.cluster_id
            GROUP BY g.query_id, g.section, g.cluster_id, g.size, t.majority""", "tagvec", "qvec", "qitem", "nb", "pg", recursive=[*stages, "three_ AS (SELECT * FROM st3)"]),
        "threshold_sweep": s("SELECT query_id, t AS threshold, count(DISTINCT c) AS n_clusters FROM (SELECT query_id, item_id, t, min(other) AS c FROM reach GROUP BY ALL) GROUP BY query_id, t", "res", "pairs",
            recursive=_components("r.t", ", (SELECT unnest([0.05::DOUBLE, 0.1::DOUBLE, 0.2::DOUBLE, 0.4::DOUBLE]) AS t) AS g")),
        "histogram_features": s("SELECT vec_id, array_to_string(counts, ',') AS counts FROM hist", "hist"),
        "visual_pairs": s(
            """SELECT a.vec_id % 25 AS query_id, a.vec_id AS i, b.vec_id AS j, round(list_sum([least(a.counts[CAST(k AS BIGINT)], b.counts[CAST(k AS BIGINT)]) for k in range(1, 9)]) / greatest(list_sum(a.counts), list_sum(b.counts)), 6) AS sim
            FROM hist a JOIN hist b ON a.vec_id % 25 = b.vec_id % 25 AND a.vec_id < b.vec_id""", "hist"),
        "cluster_profiles": s("SELECT query_id, cluster_id, concept_id, round(sum(weight), 6) AS weight FROM fam JOIN qvec USING (query_id, item_id) GROUP BY query_id, cluster_id, concept_id", "fam", "qvec"),
        "expanded_vectors": _expand("five.weight / nb.out_degree"),
        "expanded_inherit": _expand("five.weight"),
        "expanded_recompute": _expand("nb.n * coalesce(idf.idf, 0)"),
        "expanded_keep_source": _expand("five.weight / nb.out_degree", _KEEP),
        "describe_clusters": s(
            """SELECT query_id, cluster_id, CAST(r AS INTEGER) AS rank, concept_id, title, round(w, 6) AS score FROM (
              SELECT *, row_number() OVER (PARTITION BY query_id, cluster_id ORDER BY round(w, 12) DESC, concept_id) AS r FROM (
                SELECT query_id, cluster_id, concept_id, sum(weight) AS w FROM fam JOIN qvec USING (query_id, item_id) GROUP BY ALL))
            LEFT JOIN (SELECT concept_id, min(surface) AS title FROM kb GROUP BY concept_id) USING (concept_id) WHERE r <= 10""", "fam", "qvec", "kb"),
        "sections": s(
            """SELECT query_id, CAST(section AS INTEGER) AS section, cluster_id, size, CAST(place AS INTEGER) AS place, item_id FROM (
              SELECT f.query_id, g.section, f.cluster_id, g.size, f.item_id, row_number() OVER (PARTITION BY f.query_id, f.cluster_id ORDER BY r.rank, f.item_id) AS place
              FROM fam f JOIN (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY size DESC, cluster_id) AS section FROM (SELECT query_id, cluster_id, count(*) AS size FROM fam GROUP BY ALL)) g
                ON f.query_id = g.query_id AND f.cluster_id = g.cluster_id AND g.section <= 2
              JOIN res r ON f.query_id = r.query_id AND f.item_id = r.page_id) WHERE place <= 5""", "fam", "res"),
        "grid_legal": s(
            f"SELECT query_id, context, representation, clusterer, legal, CASE WHEN legal THEN n ELSE 0 END AS n_items FROM (SELECT query_id, count(*) AS n FROM res GROUP BY query_id), (VALUES {legal}) AS t(context, representation, clusterer, legal)",
            "res"),
        "trivial_groups": s("SELECT query_id, page_id AS item_id, min(page_id) OVER (PARTITION BY query_id) AS cluster_id, 'one' AS kind FROM res UNION ALL SELECT query_id, page_id, page_id, 'alone' FROM res", "res"),
        "contingency": s("SELECT * FROM cells", "cells"),
        "purity": s(f"SELECT query_id, round(purity, 6) AS purity FROM ({_PURITY})", "cells"),
        "inverse_purity": s(f"SELECT query_id, round(inv_purity, 6) AS inv_purity FROM ({_INVERSE})", "cells"),
        "f1": s(f"SELECT query_id, round(purity, 6) AS purity, round(inv_purity, 6) AS inv_purity, round(2 * purity * inv_purity / (purity + inv_purity), 6) AS f1 FROM ({_PURITY}) JOIN ({_INVERSE}) USING (query_id)", "cells"),
        "mutual_information": s(f"SELECT query_id, round(mi, 6) AS mi FROM ({_MI})", "cells"),
        "entropies": s(f"SELECT query_id, round(h_c, 6) AS h_c, round(h_l, 6) AS h_l FROM ({_HC}) JOIN ({_HL}) USING (query_id)", "cells"),
        "nmi": s(f"SELECT query_id, round(CASE WHEN h_c + h_l > 0 THEN mi / ((h_c + h_l) / 2) ELSE 1 END, 6) AS nmi FROM ({_MI}) JOIN ({_HC}) USING (query_id) JOIN ({_HL}) USING (query_id)", "cells"),
        "score_table": s("SELECT method, query_id, round(f1, 6) AS f1, round(nmi, 6) AS nmi FROM table_rows", "table_rows"),
        "score_pivot": s("SELECT query_id, " + ", ".join(f"round(max({m}) FILTER (method = '{k}'), 6) AS {k}_{m}" for k in ("families", "fives", "one") for m in ("f1", "nmi")) + " FROM table_rows GROUP BY query_id", "table_rows"),
        "score_rollup": s("SELECT method, query_id, round(avg(f1), 6) AS f1, CAST(grouping(method, query_id) AS INTEGER) AS level FROM scores GROUP BY ROLLUP (method, query_id)", "scores"),
        "winners": s("SELECT query_id, (list(method ORDER BY round(f1, 9) DESC, method))[1] AS method, round(max(round(f1, 9)), 6) AS score FROM scores GROUP BY query_id", "scores"),
        "gains": s("SELECT m.method, round(m.f1 - b.f1, 6) AS f1_gain, round(m.nmi - b.nmi, 6) AS nmi_gain FROM table_rows m, table_rows b WHERE m.query_id IS NULL AND b.query_id IS NULL AND b.method = 'one'", "table_rows"),
        "misplaced": s(
            """SELECT f.query_id, f.item_id, f.cluster_id % 5 AS cluster_id, p.lang AS label, t.majority FROM fam f JOIN pg p ON f.item_id = p.page_id
            JOIN (SELECT query_id, cluster_id, (list(label ORDER BY n DESC, label))[1] AS majority FROM cells GROUP BY ALL) t ON t.query_id = f.query_id AND t.cluster_id = f.cluster_id % 5 WHERE p.lang <> t.majority""", "fam", "pg", "cells"),
        "partition_diff": s(
            "SELECT query_id, item_id, a.cluster_id AS cluster_a, b.cluster_id AS cluster_b FROM g a FULL JOIN h b USING (query_id, item_id) WHERE a.cluster_id IS DISTINCT FROM b.cluster_id",
            "qvec", "qitem", recursive=[*groups("g", "qvec", "qitem", 0.1, "average"), *groups("h", "qvec", "qitem", 0.1, "complete")]),
        "events_tumbling": s(_windows(6, 6), "ev"),
        "events_sliding": s(_windows(6, 3), "ev"),
        "events_session": s(
            """SELECT min(us) AS start_us, max(us) + 600000000 AS end_us, user_id, count(*) AS n, round(sum(value), 4) AS total FROM (
              SELECT *, sum(CASE WHEN before IS NULL OR us - before >= 600000000 THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS g
              FROM (SELECT *, lag(us) OVER (PARTITION BY user_id ORDER BY us, event_id) AS before FROM ev)) GROUP BY user_id, g""", "ev"),
        "events_interval_click": "SELECT c.event_id AS click_id, v.event_id AS view_id FROM events c JOIN events v ON c.user_id = v.user_id AND c.event_type = 'click' AND v.event_type = 'view' AND c.ts BETWEEN v.ts AND v.ts + INTERVAL 10 MINUTES",
        "events_asof": """SELECT c.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'click') c
            ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON c.user_id = v.user_id AND c.ts >= v.ts""",
        "events_props_json": "SELECT event_type, CAST(sum(CAST(props->>'$.k' AS INTEGER)) AS BIGINT) AS sum_k, count(props->>'$.k') AS n FROM events GROUP BY event_type",
        "join_semi": "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)",
        "join_anti": "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)",
        "join_full": s("SELECT coalesce(l.doc_id, p.doc_id) AS doc_id, toxic, page_id FROM (SELECT doc_id, toxic FROM labels WHERE toxic = 1 OR quality = 0) l FULL JOIN pg p ON l.doc_id = p.doc_id", "pg"),
        "join_range": "SELECT band, count(*) AS n FROM events JOIN (VALUES (0, 0, 20), (1, 10, 30), (2, 100, 1000)) AS t(band, low, high) ON value >= low AND value < high GROUP BY band",
        "join_lateral": s("SELECT concept_id, neighbour, n FROM (SELECT *, row_number() OVER (PARTITION BY concept_id ORDER BY n DESC, neighbour) AS r FROM nb) WHERE r <= 3", "nb"),
        "join_salted": "SELECT p_brand, round(sum(l_quantity), 2) AS quantity, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_brand",
        "agg_cube": "SELECT l_returnflag, l_linestatus, round(avg(l_quantity), 6) AS l_quantity, CAST(grouping(l_returnflag, l_linestatus) AS INTEGER) AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
        "agg_grouping_sets": "SELECT l_returnflag, l_linestatus, round(avg(l_quantity), 6) AS l_quantity FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
        "agg_percentile": "SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median_sim FROM events GROUP BY event_type",
        "window_frames": "SELECT event_id, round(sum(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS framed, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)",
        "window_ranks": "SELECT p_partkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)",
        "set_intersect": s("SELECT concept_id FROM links JOIN art USING (article_id) WHERE lang = 'en' INTERSECT SELECT concept_id FROM links JOIN art USING (article_id) WHERE lang <> 'en'", "links", "art"),
        "set_except": s("SELECT concept_id FROM links JOIN art USING (article_id) WHERE lang = 'en' EXCEPT ALL SELECT concept_id FROM links JOIN art USING (article_id) WHERE lang <> 'en'", "links", "art"),
        "set_intersect_all": s("SELECT surface FROM links JOIN art USING (article_id) WHERE lang = 'en' INTERSECT ALL SELECT surface FROM links JOIN art USING (article_id) WHERE lang <> 'en'", "links", "art"),
        "set_union": s("SELECT surface, count(*) AS n FROM (SELECT surface FROM kb UNION ALL SELECT surface FROM links) GROUP BY surface", "kb", "links"),
        "stratified_sample": "SELECT doc_id, lang FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) < CASE lang WHEN 'en' THEN 0.1::DOUBLE WHEN 'de' THEN 0.3::DOUBLE WHEN 'fr' THEN 0.5::DOUBLE ELSE 0 END * 4294967296",
        "join_nested_loop": s(
            """SELECT threshold, count(*) AS n_merges FROM (SELECT round(total / n, 12) AS v, row_number() OVER (PARTITION BY query_id, step ORDER BY round(total / n, 12) DESC, a, b) AS r FROM g_log WHERE kind = 0) JOIN (SELECT unnest([0.05::DOUBLE, 0.1::DOUBLE, 0.25::DOUBLE, 0.5::DOUBLE]) AS threshold) ON v >= threshold
            WHERE r = 1 GROUP BY threshold""", "qvec", "qitem", recursive=groups("g", "qvec", "qitem", 0.0, "average")),
        "score_unpivot": s(
            """SELECT query_id, method || '_' || measure AS measure, round(value, 6) AS value FROM (SELECT method, query_id, unnest(['f1', 'nmi']) AS measure, unnest([f1, nmi]) AS value FROM table_rows WHERE method IN ('families', 'one'))""", "table_rows"),
        "score_cube": s("SELECT method, query_id, round(avg(nmi), 6) AS nmi, CAST(grouping(method, query_id) AS INTEGER) AS level FROM scores GROUP BY CUBE (method, query_id)", "scores"),
        "window_tiles": """SELECT p_partkey, CAST(ntile(4) OVER w AS INTEGER) AS quarter, first_value(p_partkey) OVER w AS smallest, last_value(p_partkey) OVER f AS largest, nth_value(p_partkey, 2) OVER f AS second,
            round(p_retailprice / sum(p_retailprice) OVER (PARTITION BY p_brand), 9) AS share FROM part
            WINDOW w AS (PARTITION BY p_brand ORDER BY p_size, p_partkey), f AS (PARTITION BY p_brand ORDER BY p_size, p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""",
        "window_range_frame": "SELECT p_partkey, CAST(sum(p_partkey) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS BIGINT) AS framed FROM part",
        "offset_page": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 40",
        "agg_filtered": """SELECT o_custkey, count(*) FILTER (o_orderstatus = 'F') AS finished, round(stddev(o_totalprice), 2) AS spread, arg_max(o_orderstatus, o_totalprice) AS dearest FROM orders GROUP BY o_custkey
            HAVING count(*) FILTER (o_orderstatus = 'F') >= 2""",
        "fn_strings": s(
            """SELECT article_id, upper(surface[1:1]) || surface[2:] AS capital, reverse(surface) AS backwards, CAST(levenshtein(regexp_replace(surface, '[^a-z]', '', 'g'), reverse(regexp_replace(surface, '[^a-z]', '', 'g'))) AS INTEGER) AS distance, CAST(instr(surface, 'e') AS INTEGER) AS first_e,
            translate(surface, 'aeiou', 'AEIOU') AS vowels, substr(surface, 1, 2) || '-' || length(surface) AS code FROM kb""", "kb"),
        "fn_urls": "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path, md5(url_decode(url_encode(url))) AS decoded_md5 FROM pages",
        "fn_dates": "SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, count(*) AS n, CAST(sum(hour(ts)) AS BIGINT) AS hours, CAST(max(date_diff('day', DATE '2020-01-01', CAST(ts AS DATE))) AS INTEGER) AS days FROM events GROUP BY 1, 2",
        "fn_maps": f"SELECT item_id, word, count(*) * length(word) AS letters FROM (SELECT item_id, unnest({words('text')}) AS word FROM benchmark) GROUP BY item_id, word HAVING count(*) >= 2",
        "fn_sparse_dot": """WITH m AS (SELECT l_orderkey, l_partkey % 10 AS k, sum(l_quantity) AS q FROM lineitem GROUP BY ALL)
            SELECT a.l_orderkey, round(coalesce(sum(x.q * y.q), 0), 4) AS dot FROM (SELECT DISTINCT l_orderkey FROM m) a JOIN (SELECT DISTINCT l_orderkey FROM m) b ON b.l_orderkey = a.l_orderkey + 1
            LEFT JOIN m x ON x.l_orderkey = a.l_orderkey LEFT JOIN m y ON y.l_orderkey = b.l_orderkey AND y.k = x.k GROUP BY a.l_orderkey""",
        "fn_variant": "SELECT event_id, CAST(props->>'$.k' AS INTEGER) AS k FROM events",
        "fn_math": """SELECT p_partkey, round(sqrt(p_retailprice), 6) AS root, round(ln(p_retailprice), 6) AS ln, round(p_retailprice / nullif(p_size, 1), 6) AS each, greatest(p_size, 20) AS at_least,
            CASE WHEN p_size > 25 THEN 'large' ELSE 'small' END AS kind, round(power(p_size, 2), 0) AS square FROM part""",
        "copies_together": s("SELECT s.query_id, p.doc_id, count(*) AS n, count(DISTINCT s.cluster_id) AS n_clusters FROM st3 s JOIN pg p ON s.item_id = p.page_id GROUP BY s.query_id, p.doc_id HAVING count(*) > 1", "tagvec", "qvec", "qitem", "nb", "pg", recursive=stages),
        "result_list_names": s(
            f"""SELECT * FROM (SELECT query_id, query, page_id, hits, CAST(row_number() OVER (PARTITION BY query_id ORDER BY hits DESC, page_id) AS INTEGER) AS rank FROM pw JOIN (
              SELECT query_id, query FROM q UNION ALL SELECT nth + {len(LABELLED) - 1}, word FROM (SELECT word, row_number() OVER (ORDER BY n_pages DESC, word) AS nth FROM (
                SELECT word, n_pages FROM (SELECT word, lang, count(*) AS n, sum(count(*)) OVER (PARTITION BY word) AS n_pages FROM pw GROUP BY word, lang)
                WHERE n >= 3 AND n >= 0.10::DOUBLE * n_pages GROUP BY word, n_pages HAVING count(*) >= 2 ORDER BY n_pages DESC, word LIMIT 56)) WHERE word NOT IN (SELECT query FROM q)) ON word = query) WHERE rank <= 100""", "pw", "q"),
        "k_slider": s(
            "SELECT query_id // 1000 AS query_id, CAST(query_id % 1000 AS INTEGER) AS k, count(*) AS n_items, count(DISTINCT cluster_id) AS n_clusters FROM g GROUP BY ALL", "vec", "res",
            recursive=["kitem AS MATERIALIZED (SELECT query_id * 1000 + k AS query_id, page_id AS item_id FROM res JOIN (SELECT unnest([10, 20, 50, 100]) AS k) ON rank <= k)",
            "kvec AS MATERIALIZED (SELECT query_id, item_id, concept_id, weight FROM kitem JOIN vec USING (item_id))", *groups("g", "kvec", "kitem", 0.1, "average")]),
        "adhoc_words": s(
            f"""SELECT word, turns, n_pages, n_langs FROM (SELECT word, count(*) AS turns FROM (SELECT DISTINCT conv_id, turn, row_number() OVER () AS r, unnest(list_distinct({words("text")})) AS word FROM conversations WHERE role = 'user') GROUP BY word)
            JOIN (SELECT word, count(*) AS n_pages, count(DISTINCT lang) AS n_langs FROM pw GROUP BY word) USING (word)""", "pw"),
        "linkage_agreement": s(
            f"SELECT query_id, round(CASE WHEN h_c + h_l > 0 THEN mi / ((h_c + h_l) / 2) ELSE 1 END, 6) AS nmi FROM ({_MI}) JOIN ({_HC}) USING (query_id) JOIN ({_HL}) USING (query_id)".replace("FROM cells", "FROM mine"),
            "qvec", "qitem", recursive=[*groups("g", "qvec", "qitem", 0.1, "average"), *groups("h", "qvec", "qitem", 0.1, "complete"),
            "mine AS MATERIALIZED (SELECT g.query_id, g.cluster_id, h.cluster_id AS label, count(*) AS n FROM g JOIN h USING (query_id, item_id) GROUP BY ALL)"]),
        "score_panel": s(
            f"""SELECT query_id, round(purity, 6) AS purity, round(inv_purity, 6) AS inv_purity, round(2 * purity * inv_purity / (purity + inv_purity), 6) AS f1, round(mi, 6) AS mi, round(h_c, 6) AS h_c, round(h_l, 6) AS h_l,
            round(CASE WHEN h_c + h_l > 0 THEN mi / ((h_c + h_l) / 2) ELSE 1 END, 6) AS nmi FROM ({_PURITY}) JOIN ({_INVERSE}) USING (query_id) JOIN ({_MI}) USING (query_id) JOIN ({_HC}) USING (query_id) JOIN ({_HL}) USING (query_id)""".replace("FROM cells", "FROM mine"),
            "tagvec", "qvec", "qitem", "nb", "pg", recursive=[*stages, "mine AS MATERIALIZED (SELECT s.query_id, s.cluster_id, p.lang AS label, count(*) AS n FROM st3 s JOIN pg p ON s.item_id = p.page_id GROUP BY ALL)"]),
        "w11_relational": s(
            f"""SELECT query_id, round(purity, 6) AS purity, round(inv_purity, 6) AS inv_purity, round(2 * purity * inv_purity / (purity + inv_purity), 6) AS f1, round(mi, 6) AS mi, round(h_c, 6) AS h_c, round(h_l, 6) AS h_l,
            round(CASE WHEN h_c + h_l > 0 THEN mi / ((h_c + h_l) / 2) ELSE 1 END, 6) AS nmi FROM ({_PURITY}) JOIN ({_INVERSE}) USING (query_id) JOIN ({_MI}) USING (query_id) JOIN ({_HC}) USING (query_id) JOIN ({_HL}) USING (query_id)""".replace("FROM cells", "FROM mine"),
            "ovec", recursive=["titem AS MATERIALIZED (SELECT o_custkey AS query_id, o_orderkey AS item_id FROM orders JOIN customer ON o_custkey = c_custkey)",
            "tvec AS MATERIALIZED (SELECT query_id, item_id, concept_id, weight FROM titem JOIN ovec USING (item_id) WHERE weight > 0)", *groups("g", "tvec", "titem", 0.05, "average"),
            "mine AS MATERIALIZED (SELECT query_id, cluster_id, o_orderpriority AS label, count(*) AS n FROM g JOIN orders ON item_id = o_orderkey GROUP BY ALL)"]),
        "hash_sample": "SELECT doc_id, lang FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 8) AS BIGINT) < 0.2::DOUBLE * 4294967296",
        "topk_group": "SELECT o_custkey, o_orderkey, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3",
        "text_bigrams": f"SELECT gram, count(*) AS n FROM (SELECT unnest([ws[CAST(k AS BIGINT)] || ' ' || ws[CAST(k + 1 AS BIGINT)] for k in range(1, len(ws))]) AS gram FROM (SELECT {words('text')} AS ws FROM benchmark)) GROUP BY gram",
        "vector_self_cosine": "SELECT vec_id, round(list_cosine_similarity(embedding::DOUBLE[], embedding::DOUBLE[]), 6) AS sim FROM embeddings",
    }
