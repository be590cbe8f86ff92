"""A registry of queries with SQL twins, and the shared common table expressions of those."""

from __future__ import annotations


class Catalog:
    def __init__(self):
        self.queries, self.oracle = {}, {}

    def add(self, name: str, sql: str | None = None, needs: tuple[str, ...] = ()):
        def keep(f):
            self.queries[name] = f
            if sql:
                self.oracle[name] = with_parts(needs).rstrip() + sql if sql.startswith(",") else with_parts(needs) + sql
            return f

        return keep


TOKENS = "list_filter(string_split_regex(lower({}), '[^\\p{{L}}\\p{{N}}]+'), lambda x: x <> '')"
BUCKET = "(('0x' || substr(md5(CAST({} AS VARCHAR)), 1, 8))::BIGINT % 100)"


def scaled(x: str, factor: str = "1e6") -> str:
    return f"CAST(floor(({x}) * {factor} + 0.5) AS BIGINT)"


PARTS: dict[str, tuple[tuple[str, ...], str]] = {
    "line": ((), "SELECT doc_id, lang, source, unnest(string_split(text, chr(10))) AS line, unnest(generate_series(1, len(string_split(text, chr(10))))) AS line_no FROM documents"),
    "sent": (("line",), r"SELECT doc_id, lang, source, line_no, unnest(string_split_regex(line, '[.!?]+\s+')) AS text, unnest(generate_series(1, len(string_split_regex(line, '[.!?]+\s+')))) AS sent_no FROM line"),
    "b1a": (("sent",), f"SELECT *, {BUCKET.format('doc_id')} AS b FROM (SELECT doc_id, line_no, sent_no, {TOKENS.format('text')} AS src_tok FROM sent WHERE lang = 'en') WHERE len(src_tok) BETWEEN 3 AND 40"),
    "b1b": (("b1a",), "SELECT *, list_transform(src_tok, lambda w: reverse(w) || CASE WHEN b >= 23 AND unicode(w) % 5 = 0 THEN 'o' ELSE '' END) AS plain, list_transform(generate_series(1, len(src_tok)), lambda i: CASE WHEN i % 2 = 1 AND i < len(src_tok) AND length(src_tok[i]) <= 2 THEN i + 1 WHEN i % 2 = 0 AND length(src_tok[i - 1]) <= 2 THEN i - 1 ELSE i END) AS place FROM b1a"),
    "b1": (("b1b",), "SELECT doc_id || ':' || line_no || ':' || sent_no AS pair_id, CASE WHEN b < 12 THEN 'in' ELSE 'pool' END AS domain, b BETWEEN 12 AND 22 AS planted, b, src_tok, list_transform(place, lambda i: plain[i]) AS tgt_tok, place FROM b1b"),
    "zip_side": (("sent",), f"SELECT source, lang, text, tok, row_number() OVER (PARTITION BY source, lang ORDER BY doc_id, line_no, sent_no) AS k FROM (SELECT *, {TOKENS.format('text')} AS tok FROM sent WHERE lang IN ('en', 'de')) WHERE len(tok) > 0"),
    "b3": (("zip_side",), "SELECT source || ':' || k AS pair_id, source, e.text AS src, d.text AS tgt, e.tok AS src_tok, d.tok AS tgt_tok FROM (SELECT * FROM zip_side WHERE lang = 'en') e JOIN (SELECT * FROM zip_side WHERE lang = 'de') d USING (source, k)"),
    "b2": ((), "SELECT u.conv_id || ':' || u.turn AS pair_id, u.text AS src, a.text AS tgt FROM conversations u JOIN conversations a ON a.conv_id = u.conv_id AND a.turn = u.turn + 1 WHERE u.role = 'user' AND a.role = 'assistant'"),
    # bigram events of both sides of the cipher bitext
    "side": (("b1",), "SELECT pair_id, domain, planted, 'src' AS side, src_tok AS tok FROM b1 UNION ALL SELECT pair_id, domain, planted, 'tgt', tgt_tok FROM b1"),
    "ev": (("side",), "SELECT pair_id, domain, planted, side, coalesce(tok[i], '</s>') AS w, CASE WHEN i = 1 THEN '<s>' ELSE tok[i - 1] END AS h FROM (SELECT *, unnest(generate_series(1, len(tok) + 1)) AS i FROM side)"),
    "c2": (("ev",), "SELECT side, h, w, count(*) FILTER (domain = 'in') AS ci, count(*) FILTER (domain = 'pool') AS co FROM ev GROUP BY side, h, w"),
    "c1": (("c2",), "SELECT side, h, sum(ci) AS hi, sum(co) AS ho FROM c2 GROUP BY side, h"),
    "vv": (("c2",), "SELECT side, count(DISTINCT w) + 1 AS v FROM c2 GROUP BY side"),
    "lp": (("c2", "c1", "vv"), "SELECT side, h, w, log2((ci + 0.1) / (hi + 0.1 * v)) AS li, log2((co + 0.1) / (ho + 0.1 * v)) AS lo FROM c2 JOIN c1 USING (side, h) JOIN vv USING (side)"),
    "ent": (("ev", "lp"), "SELECT pair_id, domain, any_value(planted) AS planted, side, -avg(li) AS h_in, -avg(lo) AS h_out, count(*) AS n FROM ev JOIN lp USING (side, h, w) GROUP BY pair_id, domain, side"),
    "scores": (("ent",), "SELECT s.pair_id, s.planted, s.h_in AS h_in_src, s.h_out AS h_out_src, t.h_in AS h_in_tgt, t.h_out AS h_out_tgt, s.n AS n_src, t.n AS n_tgt FROM (SELECT * FROM ent WHERE side = 'src' AND domain = 'pool') s JOIN (SELECT * FROM ent WHERE side = 'tgt' AND domain = 'pool') t USING (pair_id)"),
    "cpd": (("scores",), f"SELECT *, {scaled('abs(pow(2, h_in_src) - pow(2, h_out_src)) + abs(pow(2, h_in_tgt) - pow(2, h_out_tgt))', '1e3')} AS score_milli FROM scores"),
    "ranked": (("cpd",), "SELECT pair_id, planted, score_milli, row_number() OVER (ORDER BY score_milli, pair_id) AS rank FROM cpd"),
}


def with_parts(needs: tuple[str, ...]) -> str:
    order: list[str] = []

    def visit(n):
        if n not in order:
            for x in PARTS[n][0]:
                visit(x)
            order.append(n)

    for n in needs:
        visit(n)
    return "WITH " + ", ".join(f"{n} AS ({PARTS[n][1]})" for n in order) + " " if order else ""
