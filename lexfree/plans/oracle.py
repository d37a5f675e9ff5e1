"""SQL of the registered queries for a second engine: named common tables, of which a statement takes those it needs."""

from __future__ import annotations

import re

from ..functions.chars import ALL_FUNCTION_WORDS, PARTICLE_RUN
from .params import BASELINE, DEFAULT_LAYOUT, SearchParams, SignatureLayout

WORDS = ", ".join("'" + w + "'" for w in ALL_FUNCTION_WORDS)


def char_class(x: str) -> str:
    return f"""CASE WHEN regexp_matches({x}, '^[aeiou]') THEN 'V' WHEN regexp_matches({x}, '^[a-z]') THEN 'C' WHEN regexp_matches({x}, '^\\p{{Han}}') THEN 'K'
 WHEN regexp_matches({x}, '^\\p{{Hiragana}}') THEN 'H' WHEN regexp_matches({x}, '^\\p{{Katakana}}') THEN 'T' WHEN regexp_matches({x}, '^\\p{{L}}') THEN 'A'
 WHEN regexp_matches({x}, '^\\p{{N}}') THEN 'D' WHEN regexp_matches({x}, '^[\\p{{P}}\\p{{S}}\\p{{Z}}]') THEN 'P' ELSE 'O' END"""


def placed(x: str, layout: SignatureLayout, which: int) -> str:
    code = f"CASE length({x}) WHEN 1 THEN {char_class(f'substr({x}, 1, 1)')} WHEN 2 THEN ({char_class(f'substr({x}, 1, 1)')}) || ({char_class(f'substr({x}, 2, 1)')}) ELSE '3' END"
    ranges = layout.ranges()
    named = " ".join(f"WHEN '{c}' THEN {r[which]}" for c, r in ranges.items() if c not in "123")
    rest = " ".join(f"WHEN {c} THEN {r[which]}" for c, r in ranges.items() if c in "123")
    return f"(CASE {code} {named} ELSE CASE length({x}) {rest} END END)"


NANO = "1000000000.0::DOUBLE"


class Library:
    """Common tables by name. `statement` adds those that a query mentions, and those these mention."""

    def __init__(self):
        self.tables: dict[str, str] = {}
        self._base()

    def add(self, name: str, body: str) -> str:
        self.tables.setdefault(name, body)
        return name

    def statement(self, query: str) -> str:
        order: list[str] = []

        def need(text: str) -> None:
            for name in dict.fromkeys(re.findall(r"\b[a-z]\w*\b", text)):
                if name in self.tables and name not in order:
                    need(self.tables[name])
                    if name not in order:
                        order.append(name)

        need(query)
        head = ",\n".join(f"{n} AS ({self.tables[n]})" for n in order)
        return f"WITH {head}\n{query}" if head else query

    def _base(self) -> None:
        a = self.add
        a("t_docs", "SELECT doc_id, coalesce(text, '') AS text, lang, source FROM documents")
        a("t_corpus", r"SELECT doc_id, doc_id + 1 AS ord, body, length(body) AS len, lang, source FROM (SELECT doc_id, regexp_replace(lower(text), '[^\p{L}\p{N}]+', '', 'g') AS body, lang, source FROM t_docs)")
        a("t_words", r"SELECT doc_id, unnest(w) AS word, unnest(range(len(w))) AS pos FROM (SELECT doc_id, regexp_extract_all(lower(text), '\p{L}+') AS w FROM t_docs)")
        a("t_lists", "SELECT ord, string_split(body, '') AS l FROM t_corpus WHERE len > 0")
        a("t_chars", "SELECT ord, unnest(l) AS ch, unnest(range(len(l))) AS i FROM t_lists")
        a("t_pairs", "SELECT ord, unnest(list_transform(range(1, len(l)), lambda i: l[i] || l[i + 1])) AS pair, unnest(range(len(l) - 1)) AS i FROM t_lists WHERE len(l) > 1")
        a("t_coll", "SELECT count(*) AS n_docs, sum(len)::BIGINT AS total_len, sum(len)::DOUBLE / count(*) AS avg_len, min(len) AS min_len, max(len) AS max_len FROM t_corpus")
        a("t_edges", """SELECT ch, count(*) AS n, count(*) FILTER (k = 0) AS n_head, count(*) FILTER (k = m - 1) AS n_tail, count(*) FILTER (k = 0) / count(*) AS p_head, count(*) FILTER (k = m - 1) / count(*) AS p_tail
 FROM (SELECT unnest(string_split(word, '')) AS ch, unnest(range(length(word))) AS k, length(word) AS m FROM t_words) GROUP BY ch""")
        a("t_charcounts", f"SELECT ch, {char_class('ch')} AS m, count(*) AS n FROM t_chars GROUP BY ch")
        a("t_paircounts", f"SELECT pair, substr(pair, 1, 1) AS c1, substr(pair, 2, 1) AS c2, {char_class('substr(pair, 1, 1)')} AS m1, {char_class('substr(pair, 2, 1)')} AS m2, n FROM (SELECT pair, count(*) AS n FROM t_pairs GROUP BY pair)")
        a("t_charprobs", "SELECT ch, m, n, n / sum(n) OVER () AS p FROM t_charcounts")
        a("t_classprobs", "SELECT m, n, n / sum(n) OVER () AS p FROM (SELECT m, sum(n)::BIGINT AS n FROM t_charcounts GROUP BY m)")
        a("t_inclass", "SELECT ch, m, n, n / sum(n) OVER (PARTITION BY m) AS p FROM t_charcounts")
        a("t_transitions", "SELECT m1, m2, n, n / sum(n) OVER (PARTITION BY m1) AS p FROM (SELECT m1, m2, sum(n)::BIGINT AS n FROM t_paircounts GROUP BY m1, m2)")
        a("t_givenprev", "SELECT m1, ch, n, n / sum(n) OVER (PARTITION BY m1) AS p FROM (SELECT m1, c2 AS ch, sum(n)::BIGINT AS n FROM t_paircounts GROUP BY m1, c2)")
        a("t_content", rf"SELECT item_id AS query_id, list_filter(regexp_extract_all(lower(coalesce(text, '')), '\p{{L}}+'), lambda w: length(w) >= 4 AND w NOT IN ({WORDS}))[1:6] AS w FROM benchmark")
        a("t_requests", "SELECT query_id, array_to_string(list_transform(range(1, len(w) + 1, 2), lambda i: w[i] || coalesce(w[i + 1], '')), ' ') AS request FROM t_content")
        a("t_truth", "SELECT query_id, unnest(w) AS word, unnest(range(len(w))) AS pos FROM t_content")
        a("t_breaks", "SELECT query_id, k // 2 AS pos, length(w[k + 1]) AS i FROM (SELECT query_id, w, unnest(range(0, len(w), 2)) AS k FROM t_content) WHERE k + 1 < len(w)")
        a("t_compounds", rf"SELECT * FROM (SELECT query_id, unnest(c) AS compound, unnest(range(len(c))) AS pos FROM (SELECT query_id, regexp_extract_all(lower(request), '\p{{Han}}+|\p{{Hiragana}}+|\p{{Katakana}}+|\p{{L}}+|\p{{N}}+') AS c FROM t_requests)) WHERE compound NOT IN ({WORDS}) AND NOT regexp_matches(compound, '{PARTICLE_RUN}')")
        a("t_cchars", "SELECT query_id, pos, compound, unnest(string_split(compound, '')) AS ch, unnest(range(length(compound))) AS k FROM t_compounds")
        a("t_probs", "SELECT query_id, pos, compound, k AS i, p FROM (SELECT c.query_id, c.pos, c.compound, c.k, coalesce(lag(e.p_tail) OVER (PARTITION BY c.query_id, c.pos ORDER BY c.k), 0.0) * coalesce(e.p_head, 0.0) AS p FROM t_cchars c LEFT JOIN t_edges e USING (ch)) WHERE k > 0")
        a("t_qrels", "SELECT b.item_id AS query_id, d.doc_id FROM documents d JOIN benchmark b ON contains(d.text, b.text)")
        a("t_wordterms", "SELECT query_id, word AS term, count(*)::INT AS qf FROM t_truth GROUP BY query_id, word")
        a("t_posts", "SELECT w.word AS term, w.doc_id + 1 AS ord, count(*) AS tf, c.len FROM t_words w JOIN t_corpus c USING (doc_id) GROUP BY ALL")

    # ---- terms, codes, hits: named after their parameters ----

    def segments(self, threshold: float) -> str:
        n = f"t_seg{_tag(threshold)}"
        return self.add(n, f"""SELECT query_id, pos, (dense_rank() OVER (PARTITION BY query_id, pos ORDER BY g) - 1)::INT AS seg, word FROM (SELECT query_id, pos, g, string_agg(ch, '' ORDER BY k) AS word FROM
 (SELECT c.*, sum(CASE WHEN p.p > {threshold} THEN 1 ELSE 0 END) OVER (PARTITION BY c.query_id, c.pos ORDER BY c.k) AS g FROM t_cchars c LEFT JOIN t_probs p ON p.query_id = c.query_id AND p.pos = c.pos AND p.i = c.k) GROUP BY query_id, pos, g)""")

    def terms(self, threshold: float) -> str:
        return self.add(f"t_terms{_tag(threshold)}", f"SELECT query_id, word AS term, count(*)::INT AS qf FROM {self.segments(threshold)} GROUP BY query_id, word")

    def gram_terms(self, n: int) -> str:
        return self.add(f"t_gramterms{n}", f"SELECT query_id, term, count(*)::INT AS qf FROM (SELECT query_id, unnest(CASE WHEN length(compound) < {n} THEN [compound] ELSE list_transform(range(1, length(compound) - {n} + 2), lambda i: substr(compound, i, {n})) END) AS term FROM t_compounds) GROUP BY query_id, term")

    def features(self, layout: SignatureLayout) -> str:
        tri = " UNION ALL SELECT ord, unnest(list_transform(range(1, len(l) - 1), lambda i: l[i] || l[i + 1] || l[i + 2])) FROM t_lists WHERE len(l) > 2" if layout.trigram_bits else ""
        return self.add(f"t_features{3 if tri else ''}", f"SELECT DISTINCT ord, feature FROM (SELECT ord, ch AS feature FROM t_chars UNION ALL SELECT ord, pair FROM t_pairs{tri})")

    def hash_bit(self, x: str, layout: SignatureLayout) -> str:
        return f"({placed(x, layout, 0)} + ('0x' || substr(md5({x}), 1, 8))::BIGINT % {placed(x, layout, 1)})::INT"

    def code(self, layout: SignatureLayout) -> str:
        f, n = self.features(layout), f"t_code{_lay(layout)}"
        if layout.placement == "hash":
            return self.add(n, f"SELECT feature, {self.hash_bit('feature', layout)} AS bit FROM (SELECT DISTINCT feature FROM {f})")
        return self.add(n, f"""SELECT feature, (first + CASE WHEN (r // width) % 2 = 0 THEN r % width ELSE width - 1 - r % width END)::INT AS bit FROM
 (SELECT feature, first, width, row_number() OVER (PARTITION BY first ORDER BY n DESC, feature) - 1 AS r FROM (SELECT feature, count(*) AS n, {placed('feature', layout, 0)} AS first, {placed('feature', layout, 1)} AS width FROM {f} GROUP BY feature))""")

    def bits(self, layout: SignatureLayout = DEFAULT_LAYOUT) -> str:
        return self.add(f"t_bits{_lay(layout)}", f"SELECT DISTINCT ord, bit FROM {self.features(layout)} JOIN {self.code(layout)} USING (feature)")

    def wanted(self, terms: str, layout: SignatureLayout = DEFAULT_LAYOUT) -> str:
        tri = ", CASE WHEN len(l) > 2 THEN list_transform(range(1, len(l) - 1), lambda i: l[i] || l[i + 1] || l[i + 2]) ELSE [] END" if layout.trigram_bits else ", []::VARCHAR[]"
        fs = f"SELECT term, unnest(list_distinct(list_concat(l, list_concat(CASE WHEN len(l) > 1 THEN list_transform(range(1, len(l)), lambda i: l[i] || l[i + 1]) ELSE [] END{tri})))) AS feature FROM (SELECT DISTINCT term, string_split(term, '') AS l FROM {terms})"
        return self.add(f"t_want_{terms}{_lay(layout)}", f"SELECT *, count(*) OVER (PARTITION BY term) AS nbits FROM (SELECT DISTINCT term, coalesce(c.bit, {self.hash_bit('f.feature', layout)}) AS bit FROM ({fs}) f LEFT JOIN {self.code(layout)} c USING (feature))")

    def hits(self, terms: str, layout: SignatureLayout = DEFAULT_LAYOUT) -> str:
        return self.add(f"t_hits_{terms}{_lay(layout)}", f"SELECT w.term, b.ord FROM {self.bits(layout)} b JOIN {self.wanted(terms, layout)} w USING (bit) GROUP BY w.term, w.nbits, b.ord HAVING count(*) = w.nbits")

    def tfs(self, hits: str) -> str:
        return self.add(f"t_tf_{hits}", f"SELECT h.term, h.ord, (length(c.body) - length(replace(c.body, h.term, ''))) // length(h.term) AS tf, c.len FROM {hits} h JOIN t_corpus c USING (ord)")

    def token_tfs(self, hits: str) -> str:
        return self.add(f"t_toktf_{hits}", f"SELECT h.term, h.ord, coalesce(p.tf, 0) AS tf, c.len FROM {hits} h JOIN t_corpus c USING (ord) LEFT JOIN t_posts p ON p.term = h.term AND p.ord = h.ord")

    def weights(self, terms: str, dfs: str, kq: float = 0.0) -> str:
        """dfs: a table of term, df."""
        return self.add(f"t_w_{terms}_{dfs}", f"SELECT t.query_id, t.term, t.qf, d.df, ln(c.n_docs::DOUBLE / d.df::DOUBLE) AS idf, ln(c.n_docs::DOUBLE / d.df::DOUBLE) * (t.qf::DOUBLE / ({kq}::DOUBLE + t.qf::DOUBLE)) AS w, true AS selected FROM {terms} t JOIN {dfs} d USING (term), t_coll c")

    def df_of(self, hits: str) -> str:
        return self.add(f"t_df_{hits}", f"SELECT term, count(*) AS df FROM {hits} GROUP BY term")

    def nano(self, p: SearchParams) -> str:
        norm = f"({float(p.kd)}::DOUBLE * ({float(p.lam)}::DOUBLE * f.len::DOUBLE / c.avg_len + (1.0::DOUBLE - {float(p.lam)}::DOUBLE)))"
        return f"CASE WHEN f.tf > 0 THEN floor({NANO} * (w.w * (f.tf::DOUBLE / ({norm} + f.tf::DOUBLE))))::BIGINT ELSE 0 END"

    def scores(self, tfs: str, weights: str, p: SearchParams) -> str:
        return self.add(f"t_rel_{weights}_{tfs}_{_tag(p.kd)}_{_tag(p.lam)}", f"SELECT w.query_id, f.ord, sum({self.nano(p)})::BIGINT AS rel FROM {tfs} f JOIN {weights} w USING (term), t_coll c GROUP BY w.query_id, f.ord")

    def evaluated(self, p: SearchParams, layout: SignatureLayout = DEFAULT_LAYOUT) -> str:
        """query_id, ord, ub, rel, pos of all candidates of the benchmark's requests under p."""
        terms = self.terms(p.threshold)
        name = f"t_eval{_tag(p.threshold)}_{_tag(p.kd)}_{_tag(p.lam)}_{_tag(p.beta)}{p.beta_mode[0]}_{_tag(p.gamma)}{_lay(layout)}{p.tf_mode[0] if p.tf_mode == 'token' else ''}{p.df_policy[0] if p.df_policy == 'signature' else ''}"
        if p.df_policy == "signature" and p.beta < 1.0:
            weights = self.weights(terms, self.df_of(self.hits(terms, layout)), p.kq)
            weights = self.add(f"{weights}_{_tag(p.beta)}s", f"SELECT * REPLACE (idf > {1.0 - p.beta}::DOUBLE * max(idf) OVER (PARTITION BY query_id) AS selected) FROM {weights}")
            hits = self.add(f"{weights}_h{_lay(layout)}", f"SELECT h.* FROM {self.hits(terms, layout)} h WHERE h.term IN (SELECT term FROM {weights} WHERE selected)")
        elif p.beta == 1.0 and p.beta_mode != "printed":
            hits = self.hits(terms, layout)
            weights = self.weights(terms, self.df_of(hits), p.kq)
        else:
            hits, weights = self.selected(p, layout)
        all_hits = self.hits(terms, layout)
        tfs = self.token_tfs(all_hits) if p.tf_mode == "token" else self.tfs(all_hits)
        # frequencies of unselected terms count in candidates too: in the text, whatever the signature says
        self.add(name, f"""SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY ub DESC, ord) AS pos FROM
 (SELECT u.query_id, u.ord, (u.ub + coalesce(r.rest, 0))::BIGINT AS ub, coalesce(s.rel, 0) AS rel FROM (SELECT w.query_id, h.ord, sum(ceil({NANO} * w.w)::BIGINT) AS ub FROM {hits} h JOIN {weights} w USING (term) WHERE w.selected GROUP BY w.query_id, h.ord) u
 LEFT JOIN (SELECT query_id, sum(ceil({NANO} * ({float(p.gamma)}::DOUBLE * w))::BIGINT) AS rest FROM {weights} WHERE NOT selected GROUP BY query_id) r USING (query_id)
 LEFT JOIN {self.scores(tfs, weights, p)} s ON s.query_id = u.query_id AND s.ord = u.ord)""")
        if not p.len_corr:
            return name
        most = f"{1e9 * p.len_corr}::DOUBLE * n.n_terms"
        return self.add(f"{name}_l{_tag(p.len_corr)}", f"SELECT e.query_id, e.ord, e.ub + ceil({most})::BIGINT AS ub, e.rel + floor({most} * (c.avg_len - d.len) / (c.avg_len + d.len))::BIGINT AS rel, e.pos FROM {name} e JOIN (SELECT query_id, count(*) AS n_terms FROM {weights} GROUP BY query_id) n USING (query_id) JOIN t_corpus d USING (ord), t_coll c")

    def estimates(self, terms: str, p: SearchParams) -> str:
        raw = {"count": "c.n_docs * e", "printed": "e", "poisson": "c.n_docs * (1 - exp(-e))"}[p.df_scale]
        return self.add(f"t_est_{terms}_{p.df_form}_{p.df_scale}", f"SELECT term, least(greatest({raw}, 1.0::DOUBLE), c.n_docs::DOUBLE) AS df FROM (SELECT l.term, c.avg_len * coalesce(exp(l.ln_p), 0.0) AS e FROM {self.probability(terms, p.df_form)} l, t_coll c), t_coll c")

    def probability(self, terms: str, form: str) -> str:
        rows = f"SELECT *, lag(m) OVER (PARTITION BY term ORDER BY i) AS m1 FROM (SELECT term, ch, i, {char_class('ch')} AS m FROM (SELECT term, unnest(string_split(term, '')) AS ch, unnest(range(length(term))) AS i FROM (SELECT DISTINCT term FROM {terms})))"
        if form == "direct":
            ln = f"SELECT r.term, CASE WHEN r.i = 0 THEN ln(a.p) ELSE ln(b.p) END AS x FROM ({rows}) r LEFT JOIN t_charprobs a ON a.ch = r.ch LEFT JOIN t_givenprev b ON b.m1 = r.m1 AND b.ch = r.ch"
        else:
            ln = f"SELECT r.term, CASE WHEN r.i = 0 THEN ln(a.p) + ln(b.p) ELSE ln(a.p) + ln(t.p) END AS x FROM ({rows}) r LEFT JOIN t_inclass a ON a.ch = r.ch LEFT JOIN t_classprobs b ON b.m = r.m LEFT JOIN t_transitions t ON t.m1 = r.m1 AND t.m2 = r.m"
        return self.add(f"t_lnp_{terms}_{form}", f"SELECT term, CASE WHEN count(x) = count(*) THEN sum(round(x, 12)::DECIMAL(30,12))::DOUBLE END AS ln_p FROM ({ln}) GROUP BY term")

    def selected(self, p: SearchParams, layout: SignatureLayout) -> tuple[str, str]:
        """Hits of the terms that find candidates, and weights of all: estimates pick, counts of the signature file then replace them."""
        terms = self.terms(p.threshold)
        guess = self.weights(terms, self.estimates(terms, p), p.kq)
        share = p.beta if p.beta_mode == "printed" else 1.0 - p.beta
        name = f"{guess}_{_tag(p.beta)}{p.beta_mode[0]}"
        chosen = self.add(f"{name}_c", f"SELECT query_id, term, qf, df, idf, w, idf > {share}::DOUBLE * max(idf) OVER (PARTITION BY query_id) AS selected FROM {guess}")
        if p.beta_mode == "discard":
            chosen = self.add(f"{name}_d", f"SELECT * FROM {chosen} WHERE selected")
        all_hits = self.hits(terms, layout)
        hits = self.add(f"{name}_h{_lay(layout)}", f"SELECT h.* FROM {all_hits} h WHERE h.term IN (SELECT term FROM {chosen} WHERE selected)")
        weights = self.add(f"{name}_w{_lay(layout)}", f"""SELECT query_id, term, qf, df, ln(n_docs::DOUBLE / df) AS idf, ln(n_docs::DOUBLE / df) * (qf::DOUBLE / ({p.kq}::DOUBLE + qf::DOUBLE)) AS w, selected FROM
 (SELECT c.query_id, c.term, c.qf, CASE WHEN c.selected THEN s.df::DOUBLE ELSE c.df END AS df, c.selected, n.n_docs FROM {chosen} c LEFT JOIN {self.df_of(hits)} s USING (term), t_coll n WHERE NOT c.selected OR s.df IS NOT NULL)""")
        return hits, weights

    def stops(self, evaluated: str, p: SearchParams) -> str:
        test = ">=" if p.ties == "total" else ">"
        name = f"{evaluated}_stop_{_tag(p.alpha)}_{p.k}{p.ties[0]}"
        steps = f"SELECT query_id, f, row_number() OVER (PARTITION BY query_id ORDER BY f) AS nth, count(*) OVER (PARTITION BY query_id) AS n FROM (SELECT e.query_id, greatest(e.pos, (SELECT count(*) FROM {evaluated} b WHERE b.query_id = e.query_id AND {float(p.alpha)}::DOUBLE * b.ub {test} e.rel)) AS f FROM {evaluated} e)"
        if p.k == 0:
            return self.add(name, f"SELECT query_id, 0::BIGINT AS l_star FROM {evaluated} GROUP BY query_id")
        return self.add(name, f"SELECT query_id, coalesce(max(f) FILTER (nth = {p.k}), max(n))::BIGINT AS l_star FROM ({steps}) GROUP BY query_id")

    def ranked(self, rows: str, k: int | None, value: str = "rel") -> str:
        limit = f" WHERE rank <= {k}" if k is not None else ""
        return f"SELECT query_id, ord - 1 AS doc_id, round({value} / {NANO}, 6) AS score, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY {value} DESC, ord) AS rank FROM {rows}){limit}"

    def search(self, p: SearchParams, layout: SignatureLayout = DEFAULT_LAYOUT) -> str:
        e = self.evaluated(p, layout)
        s = self.stops(e, p)
        return self.add(f"{s}_top", self.ranked(f"(SELECT e.* FROM {e} e JOIN {s} s USING (query_id) WHERE e.pos <= s.l_star)", p.k))


def _tag(x: float) -> str:
    return f"{x:g}".replace(".", "d").replace("-", "m")


def _lay(layout: SignatureLayout) -> str:
    return "" if layout == DEFAULT_LAYOUT else f"_{layout.single_bits}_{layout.pair_bits}_{layout.trigram_bits}{layout.placement[0]}"
