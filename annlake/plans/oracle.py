"""DuckDB text of the whole method on the given tables, made from the same parameters as the plans.

Each step is a named part of one WITH clause; a ``tag`` keeps several parameter sets apart in one statement.
"""

from __future__ import annotations

from dataclasses import dataclass

from annlake.operators.families import Family
from annlake.sources.vectors import CHARS, NOISE_BASE, PRIME

SHIFT = 1 << 31


def _count(c: str) -> str:
    lit = "chr(10)" if c == "\n" else f"'{c}'"
    one = f"(length(t) - length(replace(t, {lit}, '')))"
    return f"{one} + (length(t) - length(replace(t, '{c.upper()}', '')))" if c.isalpha() else one


def histogram_sql(table: str, key: str, text: str) -> str:
    counts = ", ".join(_count(c) for c in CHARS)
    return f"""(SELECT id AS vec_id, [((c * 2000000 + greatest(list_sum(cs), 1)) // (greatest(list_sum(cs), 1) * 2))::BIGINT FOR c IN cs] AS v
      FROM (SELECT {key} AS id, [{counts}]::BIGINT[] AS cs FROM (SELECT {key}, coalesce({text}, '') AS t FROM {table})))"""


def vectors_sql(kind: str, noise: int = 0) -> str:
    """A subquery (vec_id, v)."""
    emb = "(SELECT vec_id, [floor(x::DOUBLE * 1000000 + 0.5)::BIGINT FOR x IN embedding] AS v FROM embeddings)"
    if kind == "emb64":
        return emb
    if kind == "emb192":
        return f"""(SELECT a.vec_id, a.v || b.v || c.v AS v FROM {emb} a, {emb} b, {emb} c
      WHERE b.vec_id = (a.vec_id + 1) % (SELECT count(*) FROM embeddings) AND c.vec_id = (a.vec_id + 2) % (SELECT count(*) FROM embeddings))"""
    if kind == "text32":
        return histogram_sql("documents", "doc_id", "text")
    if kind == "noise32":
        base = histogram_sql("documents", "doc_id", "text")
        step = f"((((i * 64 + d) * 1103515245 + 12345) % {PRIME}) * 48271 + 7919) % {PRIME}"
        return f"""(SELECT vec_id, v FROM {base} UNION ALL
      SELECT i + {NOISE_BASE} AS vec_id, list(lo + ({step}) % (hi - lo + 1) ORDER BY d) AS v
      FROM (SELECT unnest(range((SELECT count(*) FROM documents) * {(noise or 3) - 1})) AS i),
           (SELECT d - 1 AS d, min(x) AS lo, max(x) AS hi FROM (SELECT unnest(range(1, 33)) AS d, unnest(v) AS x FROM {base}) GROUP BY d)
      GROUP BY i)"""
    if kind == "customer":
        cents = lambda c: f"floor({c} * 100 + 0.5)::BIGINT"
        scaled = ", ".join(f"floor((f{i} - lo{i}) * 1000000 / greatest(hi{i} - lo{i}, 1))::BIGINT" for i in range(6))
        ends = ", ".join(f"min(f{i}) AS lo{i}, max(f{i}) AS hi{i}" for i in range(6))
        cols = ", ".join(f"coalesce(f{i}, 0)::BIGINT AS f{i}" for i in range(6))
        rows = f"""(SELECT c_custkey, c_nationkey, {cols} FROM (SELECT c_custkey, c_nationkey, {cents("c_acctbal")} AS f5 FROM customer)
        LEFT JOIN (SELECT o_custkey, count(*) AS f0, sum(total) AS f1, sum(lines) AS f2, sum(quantity) AS f3, sum(discount) AS f4
          FROM (SELECT o_orderkey, o_custkey, {cents("o_totalprice")} AS total FROM orders) LEFT JOIN
               (SELECT l_orderkey, count(*) AS lines, sum({cents("l_quantity")}) AS quantity, sum({cents("l_discount")}) AS discount FROM lineitem GROUP BY l_orderkey)
            ON o_orderkey = l_orderkey GROUP BY o_custkey) ON c_custkey = o_custkey)"""
        return f"(SELECT c_custkey AS vec_id, [{scaled}] AS v, c_nationkey AS nation FROM {rows}, (SELECT {ends} FROM {rows}))"
    raise ValueError(kind)


def hexkey(x: str) -> str:
    return f"upper(lpad(to_hex(({x} + {SHIFT})::BIGINT), 8, '0'))"


@dataclass
class Oracle:
    kind: str
    family: Family
    capacity: int
    probes: int
    k: int
    tag: str = ""
    vectors: str = ""

    def _n(self, text: str) -> str:
        """Names with @ get the tag."""
        return text.replace("@", self.tag)

    def parts(self) -> str:
        """All steps; those that nobody asks for aren't run."""
        f, m, w = self.family, self.family.depth, self.family.w
        digit = f"(p - ((p % {w}) + {w}) % {w}) // {w}" if f.kind == "pstable" else "(CASE WHEN p >= 0 THEN 1 ELSE 0 END)"
        resid = f"((p % {w}) + {w}) % {w}" if f.kind == "pstable" else "0"
        cols = ", ".join(f"max(CASE WHEN fn_id = {j} THEN dig END) AS d{j}, max(CASE WHEN fn_id = {j} THEN res END) AS r{j}" for j in range(m))
        out = f"""vec@ AS MATERIALIZED (SELECT * FROM {self.vectors or vectors_sql(self.kind)}),
elem@ AS (SELECT vec_id, unnest(range(1, len(v) + 1)) AS pos, unnest(v) AS x FROM vec@),
fam@(table_id, fn_id, a, b) AS (VALUES {f.sql_values()}),
fel@ AS (SELECT table_id, fn_id, b::BIGINT AS b, unnest(range(1, len(a) + 1)) AS pos, unnest(a)::BIGINT AS a FROM fam@),
proj@ AS (SELECT vec_id, table_id, fn_id, sum(x * a)::BIGINT + any_value(b) AS p FROM elem@ JOIN fel@ USING (pos) GROUP BY vec_id, table_id, fn_id),
dig@ AS (SELECT vec_id, table_id, fn_id, {digit} AS dig, {resid} AS res FROM proj@),
sig@ AS MATERIALIZED (SELECT vec_id, table_id, string_agg({hexkey("dig")}, '' ORDER BY fn_id) AS sig_key, {cols} FROM dig@ GROUP BY vec_id, table_id),
fullc@ AS (SELECT table_id, sig_key, count(*) AS n_full FROM sig@ GROUP BY table_id, sig_key),
pre@ AS (SELECT table_id, d, substr(sig_key, 1, 8 * d) AS pk, sum(n_full) AS n FROM fullc@, (SELECT unnest(range(1, {m + 1})) AS d) GROUP BY table_id, d, pk),
dir@ AS MATERIALIZED (SELECT *, substr(sig_key, 1, 8 * depth) AS bucket_key FROM (
  SELECT f.table_id, f.sig_key, any_value(f.n_full)::BIGINT AS n_full, min(p.d)::INT AS depth FROM fullc@ f JOIN pre@ p
    ON p.table_id = f.table_id AND p.pk = substr(f.sig_key, 1, 8 * p.d) WHERE p.n <= {self.capacity} OR p.d = {m} GROUP BY f.table_id, f.sig_key)),
bkt@ AS (SELECT table_id, bucket_key, any_value(depth) AS depth, sum(n_full)::BIGINT AS n_vectors, ceil(sum(n_full) / {self.capacity})::BIGINT AS n_pages FROM dir@ GROUP BY table_id, bucket_key),
qs@ AS MATERIALIZED (SELECT vec_id AS query_id FROM vec@ WHERE vec_id % 50 = 0)"""
        if m <= 7:
            out += ",\n" + self.probe_parts()
        return self._n(out)

    def probe_parts(self) -> str:
        m, w = self.family.depth, self.family.w
        delta = [f"((code // {3**j}) % 3 - 1)" for j in range(m)]
        cost = " + ".join(f"(CASE {d} WHEN 0 THEN 0 WHEN -1 THEN (r{j} // 1000) * (r{j} // 1000) ELSE (({w} - r{j}) // 1000) * (({w} - r{j}) // 1000) END)" for j, d in enumerate(delta))
        changed = " + ".join(f"abs({d})" for d in delta)
        key = " || ".join(hexkey(f"d{j} + {d}") for j, d in enumerate(delta))
        return f"""per@ AS (SELECT query_id, table_id, code, ({cost})::BIGINT AS score, {changed} AS changed, {key} AS probe_key
  FROM sig@ JOIN qs@ ON vec_id = query_id, (SELECT unnest(range({3**m})) AS code)),
probe@ AS MATERIALIZED (SELECT query_id, table_id, probe_rank::INT AS probe_rank, probe_key, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id, table_id ORDER BY score, code) AS probe_rank FROM per@) WHERE probe_rank <= {self.probes}),
stepwise@ AS (SELECT query_id, table_id, probe_rank::INT AS probe_rank, probe_key, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id, table_id ORDER BY changed, score, code) AS probe_rank FROM per@) WHERE probe_rank <= {self.probes}),
loc@ AS MATERIALIZED (
  SELECT 'adaptive' AS mode, query_id, p.table_id, probe_rank, bucket_key FROM probe@ p JOIN dir@ d ON p.table_id = d.table_id AND probe_key = sig_key
  UNION ALL SELECT 'fixed', query_id, p.table_id, probe_rank, sig_key FROM probe@ p JOIN dir@ d ON p.table_id = d.table_id AND probe_key = sig_key
  UNION ALL SELECT 'prefix_any', query_id, p.table_id, probe_rank, bucket_key FROM probe@ p JOIN bkt@ b ON p.table_id = b.table_id AND starts_with(probe_key, bucket_key)),
size@ AS (SELECT 'adaptive' AS mode, table_id, bucket_key, n_pages FROM bkt@ UNION ALL SELECT 'prefix_any', table_id, bucket_key, n_pages FROM bkt@
  UNION ALL SELECT 'fixed', table_id, sig_key, ceil(n_full / {self.capacity})::BIGINT FROM fullc@),
touch@ AS MATERIALIZED (SELECT l.mode, query_id, l.table_id, l.bucket_key, min(probe_rank) AS first_rank, any_value(n_pages) AS n_pages
  FROM loc@ l JOIN size@ s ON l.mode = s.mode AND l.table_id = s.table_id AND l.bucket_key = s.bucket_key GROUP BY l.mode, query_id, l.table_id, l.bucket_key),
held@ AS MATERIALIZED (SELECT 'adaptive' AS mode, s.table_id, bucket_key, vec_id FROM sig@ s JOIN dir@ d ON s.table_id = d.table_id AND s.sig_key = d.sig_key
  UNION ALL SELECT 'prefix_any', s.table_id, bucket_key, vec_id FROM sig@ s JOIN dir@ d ON s.table_id = d.table_id AND s.sig_key = d.sig_key
  UNION ALL SELECT 'fixed', table_id, sig_key, vec_id FROM sig@),
cand@ AS MATERIALIZED (SELECT DISTINCT t.mode, query_id, vec_id FROM touch@ t JOIN held@ h ON t.mode = h.mode AND t.table_id = h.table_id AND t.bucket_key = h.bucket_key),
pair@ AS MATERIALIZED (SELECT q.vec_id AS query_id, e.vec_id, sum((q.x - e.x) * (q.x - e.x))::BIGINT AS dist_sq
  FROM (SELECT * FROM elem@ WHERE vec_id IN (SELECT query_id FROM qs@)) q JOIN elem@ e USING (pos) GROUP BY q.vec_id, e.vec_id),
exact@ AS MATERIALIZED (SELECT query_id, rank::INT AS rank, vec_id, dist_sq FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS rank FROM pair@) WHERE rank <= {self.k}),
knn@ AS MATERIALIZED (SELECT mode, query_id, rank::INT AS rank, vec_id, dist_sq FROM (
  SELECT mode, query_id, vec_id, dist_sq, row_number() OVER (PARTITION BY mode, query_id ORDER BY dist_sq, vec_id) AS rank
  FROM cand@ JOIN pair@ USING (query_id, vec_id)) WHERE rank <= {self.k}),
hit@ AS (SELECT mode, query_id, count(*) AS hits FROM knn@ JOIN exact@ USING (query_id, vec_id) GROUP BY mode, query_id),
cost@ AS MATERIALIZED (SELECT m.mode, q.query_id, coalesce(p.n, 0)::BIGINT AS probes, (coalesce(p.n, 0) - coalesce(l.n, 0))::BIGINT AS probes_empty,
  (coalesce(l.n, 0) - coalesce(t.n, 0))::BIGINT AS probes_skipped, coalesce(t.n, 0)::BIGINT AS buckets, coalesce(t.pages, 0)::BIGINT AS pages,
  coalesce(c.n, 0)::BIGINT AS candidates, coalesce(h.hits, 0)::BIGINT AS hits
  FROM qs@ q CROSS JOIN (SELECT unnest(['adaptive', 'fixed', 'prefix_any']) AS mode) m
  LEFT JOIN (SELECT query_id, count(*) AS n FROM probe@ GROUP BY query_id) p ON p.query_id = q.query_id
  LEFT JOIN (SELECT mode, query_id, count(*) AS n FROM loc@ GROUP BY mode, query_id) l ON l.mode = m.mode AND l.query_id = q.query_id
  LEFT JOIN (SELECT mode, query_id, count(*) AS n, sum(n_pages) AS pages FROM touch@ GROUP BY mode, query_id) t ON t.mode = m.mode AND t.query_id = q.query_id
  LEFT JOIN (SELECT mode, query_id, count(*) AS n FROM cand@ GROUP BY mode, query_id) c ON c.mode = m.mode AND c.query_id = q.query_id
  LEFT JOIN hit@ h ON h.mode = m.mode AND h.query_id = q.query_id)"""

    def sql(self, select: str) -> str:
        return f"WITH {self.parts()}\n{self._n(select)}"


def union(oracles: list[tuple[object, Oracle]], select: str) -> str:
    """One statement over several parameter sets; ``select`` has $p for the parameter."""
    parts = ",\n".join(o.parts() for _, o in oracles)
    return f"WITH {parts}\n" + "\nUNION ALL\n".join(o._n(select.replace("$p", str(p))) for p, o in oracles)
