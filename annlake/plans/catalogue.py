"""Driver queries of the engine and their oracles.

A lab is an index over one kind of vectors with the parameters of the worked runs, with its query sample, probes and
exact answers, written once per session and input."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import cached_property, lru_cache

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import distance, keys
from annlake.operators import build, families, insert, measures, probe, search, signature, tree
from annlake.sources import vectors as src

from . import examples, workloads
from .oracle import Oracle, histogram_sql, union, vectors_sql


@dataclass(frozen=True)
class Setting:
    kind: str
    tables: int
    depth: int
    width: float
    capacity: int
    probes: int
    queries: int = 0  # 0: every id divisible by 50
    k: int = 20
    noise: int = 0
    sequence: str = "enumerate"
    lane: str = "expr"
    strategy: str = "counts"

    def family(self) -> families.Family:
        return _family(src.DIMS[self.kind], self.tables, self.depth, self.width)


@lru_cache(32)
def _family(dim: int, tables: int, depth: int, width: float) -> families.Family:
    return families.pstable(dim, tables, depth, width)


EMB = Setting("emb64", 2, 4, 0.8, 8, 20)
WIDE = Setting("emb192", 2, 4, 3.5, 8, 20)
TEXT = Setting("text32", 2, 6, 0.05, 8, 100)
SETTINGS = {"emb64": EMB, "emb192": WIDE, "text32": TEXT}


class Base:
    """Vectors, queries and exact answers, which all parameters of an index share."""

    def __init__(self, spark: SparkSession, sf_dir: str, s: Setting):
        self.k = s.k
        self.vectors = scratch.write(src.vectors(spark, sf_dir, s.kind, s.noise, "arrow"), "vectors")  # one pass over a text, not one a character
        self.queries = scratch.write(src.sample_queries(self.vectors, s.queries), "queries")

    @cached_property
    def truth(self) -> DataFrame:
        return scratch.write(search.exact(self.vectors, self.queries, self.k), "truth")


class Lab:
    def __init__(self, base: Base, s: Setting):
        self.s, self.family, self.capacity, self.depth, self.strategy = s, s.family(), s.capacity, s.depth, s.strategy
        self.base, self.vectors, self.queries = base, base.vectors, base.queries
        params = search.Params(s.tables, s.depth, s.capacity, s.strategy, s.lane)
        index = search.build_index(self.vectors, self.family, params)
        self.sigs = scratch.write(index.sigs, "sigs")
        self.directory = scratch.write(build.STRATEGIES[s.strategy](self.sigs, s.depth, s.capacity), "directory")
        self.index = search.Index(params, self.family, self.vectors, self.sigs, self.directory)
        self.query_sigs = self.sigs.join(self.queries.select(F.col("query_id").alias("vec_id")), "vec_id", "left_semi")
        self._runs: dict = {}

    @cached_property
    def probes(self) -> DataFrame:
        return scratch.write(probe.sequence(self.query_sigs, self.s.probes, self.family.w, self.s.depth, self.s.sequence), "probes")

    @property
    def truth(self) -> DataFrame:
        return self.base.truth

    @property
    def cells(self) -> DataFrame:
        return self.index.cells

    def run(self, mode: str, **options) -> search.SearchRun:
        key = (mode, *sorted(options.items()))
        if key not in self._runs:
            options = {"probes": self.s.probes, "probe_frame": self.probes} | options
            r = search.knn(self.index, self.queries, self.s.k, mode=mode, **options)
            self._runs[key] = r
        return self._runs[key]

    def cost(self, mode: str) -> DataFrame:
        return measures.per_query(self.run(mode), self.queries, self.truth)


_labs: dict = {}
_bases: dict = {}


def lab(spark: SparkSession, sf_dir: str, s: Setting) -> Lab:
    key = (spark.sparkContext.applicationId, sf_dir, s)
    if key not in _labs:
        of = (*key[:2], s.kind, s.noise, s.lane, s.queries, s.k)
        if of not in _bases:
            _bases[of] = Base(spark, sf_dir, s)
        _labs[key] = Lab(_bases[of], s)
    return _labs[key]


def release(spark: SparkSession) -> int:
    """Forgets all labs and deletes their tables."""
    _labs.clear()
    _bases.clear()
    return scratch.release(spark)


def oracle(s: Setting, tag: str = "") -> Oracle:
    return Oracle(s.kind, s.family(), s.capacity, s.probes, s.k, tag)


#: name -> (query, oracle text or None)
CATALOGUE: dict = {}


def entry(name: str, sql: str | None = None):
    def add(f):
        CATALOGUE[name] = (f, sql)
        return f

    return add


def both(make, kinds=("emb64", "text32")):
    """A query over the labs of several kinds, told apart by a column."""

    def run(spark, sf_dir):
        out = None
        for kind in kinds:
            rows = make(lab(spark, sf_dir, SETTINGS[kind])).withColumn("kind", F.lit(kind))
            out = rows if out is None else out.unionByName(rows)
        return out

    return run


def both_sql(select: str, kinds=("emb64", "text32")) -> str:
    return union([(f"'{k}'", oracle(SETTINGS[k], f"_{k}")) for k in kinds], select.replace("$kind", "$p AS kind"))


# --- vectors -------------------------------------------------------------------------------------------------------
def _vector_rows(v: DataFrame) -> DataFrame:
    total = F.aggregate("vq", F.lit(0).cast("bigint"), lambda acc, x: acc + x)
    return v.select("vec_id", total.alias("total"), F.array_join(F.transform("vq", lambda x: x.cast("string")), ",").alias("vq"))


for _name, _kind in (("v1_vectors_emb64", "emb64"), ("v2_vectors_emb192", "emb192"), ("v3_vectors_text32", "text32"), ("v4_noise_text32", "noise32"), ("v7_vectors_customer", "customer")):
    CATALOGUE[_name] = (lambda spark, sf, kind=_kind: _vector_rows(src.vectors(spark, sf, kind)), f"SELECT vec_id, list_sum(v)::BIGINT AS total, array_to_string(v, ',') AS vq FROM {vectors_sql(_kind)}")


CATALOGUE["v3_vectors_text32_arrow"] = (lambda spark, sf: _vector_rows(src.vectors(spark, sf, "text32", lane="arrow")), CATALOGUE["v3_vectors_text32"][1])

# --- families and signatures ---------------------------------------------------------------------------------------
@entry("m1_family", f"""WITH f AS (SELECT table_id::INT AS table_id, fn_id::INT AS fn_id, b::BIGINT AS b, (unnest(range(len(a))))::INT AS position, unnest(a)::BIGINT AS coefficient FROM (VALUES {EMB.family().sql_values()}) t(table_id, fn_id, a, b)),
v AS (SELECT position, sum(x)::BIGINT AS total FROM (SELECT unnest(range(len(v)))::INT AS position, unnest(v) AS x FROM {vectors_sql("emb64")}) GROUP BY position)
SELECT table_id, fn_id, b, position, coefficient, (coefficient * total)::BIGINT AS projected FROM f JOIN v USING (position)""")
def m1_family(spark, sf_dir):
    """The functions over the table's dimensions, and what each dimension adds to the projections of all its vectors."""
    f = EMB.family().frame(spark).select("table_id", "fn_id", "b", F.posexplode("a").alias("position", "coefficient"))
    v = src.emb64(spark, sf_dir).select(F.posexplode("vq").alias("position", "x")).groupBy("position").agg(F.sum("x").alias("total"))  # a row a dimension
    return f.join(F.broadcast(v), "position").select("table_id", "fn_id", "b", "position", "coefficient", (F.col("coefficient") * F.col("total")).alias("projected"))


for _kind, _s in SETTINGS.items():
    CATALOGUE[f"m2_signatures_{_kind}"] = (lambda spark, sf, s=_s: signature.sign(src.vectors(spark, sf, s.kind), s.family()).select("table_id", "vec_id", "sig_key"), oracle(_s).sql("SELECT table_id, vec_id, sig_key FROM sig@"))
    CATALOGUE[f"m2_signatures_{_kind}_arrow"] = (lambda spark, sf, s=_s: signature.sign(src.vectors(spark, sf, s.kind), s.family(), "arrow").select("table_id", "vec_id", "sig_key"), oracle(_s).sql("SELECT table_id, vec_id, sig_key FROM sig@"))

_SIGN = families.sign(64, 2, 8)


@entry("m1b_sign_signatures", replace(oracle(EMB), family=_SIGN).sql("SELECT table_id, vec_id, sig_key FROM sig@"))
def m1b_sign_signatures(spark, sf_dir):
    return signature.sign(src.emb64(spark, sf_dir), _SIGN).select("table_id", "vec_id", "sig_key")


@entry("m2a_truncated", oracle(TEXT).sql("SELECT table_id, vec_id, substr(sig_key, 1, 24) AS sig_key FROM sig@ WHERE table_id < 1"))
def m2a_truncated(spark, sf_dir):
    return signature.truncate(lab(spark, sf_dir, TEXT).sigs, tables=1, depth=3).select("table_id", "vec_id", "sig_key")


# --- keys ----------------------------------------------------------------------------------------------------------
# Every vector with the three ids after it, in every table, at key lengths of one to four digits.
_PAIRS = """, s AS (SELECT table_id, vec_id, substr(sig_key, 1, 8 * (1 + vec_id % 4)) AS key FROM sig@)
SELECT a.table_id, a.vec_id AS id_a, b.vec_id AS id_b, (starts_with(a.key, b.key) OR starts_with(b.key, a.key)) AS eq,
  NOT (starts_with(a.key, b.key) OR starts_with(b.key, a.key)) AND a.key < b.key AS lt,
  NOT (starts_with(a.key, b.key) OR starts_with(b.key, a.key)) AND a.key > b.key AS gt,
  len([n FOR n IN range(1, 5) IF length(a.key) >= 8 * n AND length(b.key) >= 8 * n AND substr(a.key, 1, 8 * n) = substr(b.key, 1, 8 * n)])::INT AS lcp
FROM s a JOIN s b ON a.table_id = b.table_id AND b.vec_id > a.vec_id AND b.vec_id <= a.vec_id + 3"""


@entry("m3_key_compare", oracle(EMB).sql(_PAIRS))
def m3_key_compare(spark, sf_dir):
    s = lab(spark, sf_dir, EMB).sigs.select("table_id", "vec_id", keys.prefix(F.col("sig_key"), (F.col("vec_id") % 4 + 1).cast("int")).alias("key"))
    a = s.select("table_id", F.col("vec_id").alias("id_a"), F.col("key").alias("a"), F.explode(F.array(*[F.col("vec_id") + i for i in (1, 2, 3)])).alias("id_b"))
    b = s.select("table_id", F.col("vec_id").alias("id_b"), F.col("key").alias("b"))
    x, y = F.col("a"), F.col("b")
    return a.join(b, ["table_id", "id_b"]).select("table_id", "id_a", "id_b", keys.eq(x, y).alias("eq"), keys.lt(x, y).alias("lt"), keys.gt(x, y).alias("gt"), keys.lcp(x, y).alias("lcp"))


@entry("m3b_decoded", oracle(TEXT).sql("SELECT table_id, vec_id, concat_ws(',', d0, d1, d2, d3, d4, d5) AS digits FROM sig@"))
def m3b_decoded(spark, sf_dir):
    return lab(spark, sf_dir, TEXT).sigs.select("table_id", "vec_id", F.array_join(F.transform(keys.decode(F.col("sig_key")), lambda x: x.cast("string")), ",").alias("digits"))


@entry("d1_sql_functions", oracle(EMB).sql(_PAIRS))
def d1_sql_functions(spark, sf_dir):
    keys.register(spark)
    lab(spark, sf_dir, EMB).sigs.createOrReplaceTempView("ann_signatures")
    return spark.sql("""
      WITH s AS (SELECT table_id, vec_id, ann_prefix(sig_key, cast(vec_id % 4 + 1 AS INT)) AS key FROM ann_signatures),
      a AS (SELECT *, explode(sequence(vec_id + 1, vec_id + 3)) AS id_b FROM s)
      SELECT a.table_id, a.vec_id AS id_a, id_b, ann_key_eq(a.key, b.key) AS eq, ann_key_lt(a.key, b.key) AS lt,
             ann_key_lt(b.key, a.key) AS gt, ann_lcp(a.key, b.key) AS lcp
      FROM a JOIN s b ON a.table_id = b.table_id AND a.id_b = b.vec_id""")


@entry("m3d_prefix_free", both_sql("SELECT $kind, (SELECT count(*) FROM bkt@ a JOIN bkt@ b ON a.table_id = b.table_id AND a.bucket_key <> b.bucket_key AND starts_with(b.bucket_key, a.bucket_key)) AS violations, (SELECT count(*) FROM bkt@) AS n_keys"))
def m3d_prefix_free(spark, sf_dir):
    def make(x):
        b = x.index.buckets
        bad = keys.check_prefix_free(b).agg(F.count("*").alias("violations"))
        return bad.crossJoin(b.agg(F.count("*").alias("n_keys")))  # one row each

    return both(make)(spark, sf_dir)


# --- lookup --------------------------------------------------------------------------------------------------------
_FIND = oracle(EMB).sql("SELECT DISTINCT p.table_id, probe_key AS key, bucket_key FROM probe@ p JOIN bkt@ b ON p.table_id = b.table_id AND starts_with(probe_key, bucket_key)")


def _probe_keys(x: Lab) -> DataFrame:
    return x.probes.select("table_id", F.col("probe_key").alias("key")).distinct()


for _name, _f in (("m4_find_prefix", tree.find), ("m4a_find_asof", tree.find_asof), ("j6_range_join", tree.in_range)):
    CATALOGUE[_name] = (lambda spark, sf, f=_f: f(lab(spark, sf, EMB).index.buckets, _probe_keys(lab(spark, sf, EMB))).select("table_id", "key", "bucket_key"), _FIND)


@entry("m4b_neighbours", oracle(EMB).sql("""SELECT p.table_id, p.key,
  (SELECT max(bucket_key) FROM bkt@ b WHERE b.table_id = p.table_id AND bucket_key < p.key AND NOT starts_with(p.key, bucket_key)) AS pred,
  (SELECT min(bucket_key) FROM bkt@ b WHERE b.table_id = p.table_id AND bucket_key > p.key) AS succ
FROM (SELECT DISTINCT table_id, probe_key AS key FROM probe@) p"""))
def m4b_neighbours(spark, sf_dir):
    x = lab(spark, sf_dir, EMB)
    return tree.neighbours(x.index.buckets, _probe_keys(x))


_HALF = """, half AS (SELECT vec_id < (SELECT count(*) FROM vec@) // 2 AS early, * FROM sig@),
hf AS (SELECT table_id, sig_key, count(*) AS n FROM half WHERE early GROUP BY table_id, sig_key),
hp AS (SELECT table_id, d, substr(sig_key, 1, 8 * d) AS pk, sum(n) AS n FROM hf, (SELECT unnest(range(1, 5)) AS d) GROUP BY table_id, d, pk),
hb AS (SELECT DISTINCT table_id, substr(sig_key, 1, 8 * depth) AS bucket_key FROM (SELECT f.table_id, f.sig_key, min(p.d) AS depth FROM hf f JOIN hp p ON f.table_id = p.table_id AND p.pk = substr(f.sig_key, 1, 8 * p.d) WHERE p.n <= 8 OR p.d = 4 GROUP BY f.table_id, f.sig_key))
SELECT n.table_id, n.sig_key AS key, (1 + (SELECT max(len([i FOR i IN range(1, 5) IF length(bucket_key) >= 8 * i AND substr(bucket_key, 1, 8 * i) = substr(n.sig_key, 1, 8 * i)])) FROM hb WHERE hb.table_id = n.table_id))::INT AS depth
FROM (SELECT DISTINCT table_id, sig_key FROM half WHERE NOT early) n
WHERE NOT EXISTS (SELECT 1 FROM hb WHERE hb.table_id = n.table_id AND starts_with(n.sig_key, hb.bucket_key))"""


@entry("m5_new_depth", oracle(EMB).sql(_HALF))
def m5_new_depth(spark, sf_dir):
    x = lab(spark, sf_dir, EMB)
    n = x.vectors.count() // 2
    old = build.by_counts(x.sigs.where(F.col("vec_id") < n), 4, 8)
    return insert.new_depth(build.items(old, 8), x.sigs.where(F.col("vec_id") >= n))


# --- construction --------------------------------------------------------------------------------------------------
_BUCKETS = both_sql("SELECT $kind, table_id, bucket_key, depth, n_vectors, n_pages FROM bkt@")


def _bucket_rows(directory: DataFrame, capacity: int) -> DataFrame:
    return build.items(directory, capacity).select("table_id", "bucket_key", "depth", "n_vectors", "n_pages")


for _name in ("counts", "rollup", "levels", "window"):
    CATALOGUE[f"m7_build_{_name}"] = (both(lambda x, f=build.STRATEGIES[_name]: _bucket_rows(f(x.sigs, x.depth, x.capacity), x.capacity)), _BUCKETS)
CATALOGUE["m7c_build_window_coarse"] = (both(lambda x: _bucket_rows(build.by_window(x.sigs, x.depth, x.capacity, 2), x.capacity)), _BUCKETS)
CATALOGUE["b1a_build_fixed"] = (both(lambda x: _bucket_rows(build.fixed(x.sigs, x.depth, x.capacity), x.capacity)), both_sql(f"SELECT $kind, table_id, sig_key AS bucket_key, (length(sig_key) // 8)::INT AS depth, n_full::BIGINT AS n_vectors, ceil(n_full / 8)::BIGINT AS n_pages FROM fullc@"))
CATALOGUE["m7_directory"] = (both(lambda x: x.directory), both_sql("SELECT $kind, table_id, sig_key, depth, bucket_key, n_full FROM dir@"))
CATALOGUE["m8_pages"] = (
    both(lambda x: x.index.postings),
    both_sql("SELECT $kind, table_id, bucket_key, vec_id, ((row_number() OVER w - 1) // 8)::INT AS page_no, ((row_number() OVER w - 1) % 8)::INT AS slot FROM held@ WHERE mode = 'adaptive' WINDOW w AS (PARTITION BY table_id, bucket_key ORDER BY vec_id)"),
)
CATALOGUE["m8_page_addresses"] = (
    both(lambda x: build.addressed(x.index.buckets).select("table_id", "bucket_key", "first_page", F.sha2(F.array_join("occupied", ","), 256).alias("occupied"))),
    both_sql("SELECT $kind, b.table_id, b.bucket_key, coalesce(sum(n_pages) OVER (PARTITION BY b.table_id ORDER BY b.bucket_key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS first_page, sha256(o.occ) AS occupied FROM bkt@ b JOIN (SELECT table_id, bucket_key, string_agg(sig_key, ',' ORDER BY sig_key) AS occ FROM dir@ GROUP BY table_id, bucket_key) o ON b.table_id = o.table_id AND b.bucket_key = o.bucket_key"),
)


def _appended(x: Lab) -> DataFrame:
    n = x.vectors.count() // 2
    old = x.sigs.where(F.col("vec_id") < n)
    _, directory = insert.append(old, build.by_counts(old, x.depth, x.capacity), x.sigs.where(F.col("vec_id") >= n), x.depth, x.capacity)
    return _bucket_rows(directory, x.capacity)


CATALOGUE["m9_append"] = (both(_appended), _BUCKETS)


_GONE = replace(oracle(EMB), vectors=f"(SELECT * FROM {vectors_sql('emb64')} WHERE vec_id % 3 <> 0)")
CATALOGUE["e1_delete"] = (
    lambda spark, sf: _bucket_rows(insert.remove(lab(spark, sf, EMB).sigs, lab(spark, sf, EMB).directory, lab(spark, sf, EMB).vectors.where("vec_id % 3 = 0"), 4, 8)[1], 8),
    _GONE.sql("SELECT table_id, bucket_key, depth, n_vectors, n_pages FROM bkt@"),
)


# --- probing -------------------------------------------------------------------------------------------------------
_PROBES = "SELECT $kind, query_id, table_id, probe_rank, probe_key, score FROM probe@"
CATALOGUE["m10a_probes_enumerate"] = (both(lambda x: probe.enumerate_all(x.query_sigs, x.s.probes, x.family.w, x.depth)), both_sql(_PROBES))
CATALOGUE["m10_probes_heap"] = (both(lambda x: probe.query_directed(x.query_sigs, x.s.probes, x.family.w)), both_sql(_PROBES))
CATALOGUE["m10c_probes_stepwise"] = (both(lambda x: probe.enumerate_all(x.query_sigs, x.s.probes, x.family.w, x.depth, True)), both_sql(_PROBES.replace("probe@", "stepwise@")))
CATALOGUE["m10d_probes_single"] = (both(lambda x: probe.query_directed(x.query_sigs, 1, x.family.w)), both_sql(_PROBES + " WHERE probe_rank = 1"))


def _template_sql() -> str:
    m, w, t = EMB.depth, EMB.family().w, EMB.probes
    sets = ", ".join(f"({i + 1}, {s if s else '[]::INT[]'})" for i, s in enumerate(probe.template(m, t)))
    rows = " UNION ALL ".join(f"SELECT vec_id AS query_id, table_id, {j} AS i, least(r{j} // 1000, ({w} - r{j}) // 1000) AS x, CASE WHEN r{j} // 1000 <= ({w} - r{j}) // 1000 THEN -1 ELSE 1 END AS d FROM sig@ JOIN qs@ ON vec_id = query_id" for j in range(m))
    digits = " || ".join(f"upper(lpad(to_hex((d{j} + coalesce(max(CASE WHEN i = {j} THEN dd END), 0) + 2147483648)::BIGINT), 8, '0'))" for j in range(m))
    by = ", ".join(f"d{j}" for j in range(m))
    return oracle(EMB).sql(f""", near AS (SELECT *, row_number() OVER (PARTITION BY query_id, table_id ORDER BY x, i, d) AS j FROM ({rows})),
tpl(probe_rank, places) AS (VALUES {sets}),
tp AS (SELECT probe_rank, unnest(places) AS place FROM tpl),
ch AS (SELECT n.query_id, n.table_id, tp.probe_rank, n.i, CASE WHEN place <= {m} THEN n.d ELSE -n.d END AS dd, CASE WHEN place <= {m} THEN n.x ELSE {w} // 1000 - n.x END AS xx
  FROM tp JOIN near n ON n.j = CASE WHEN place <= {m} THEN place ELSE {2 * m + 1} - place END)
SELECT q.query_id, s.table_id, t.probe_rank::INT AS probe_rank, {digits} AS probe_key, coalesce(sum(xx * xx), 0)::BIGINT AS score
FROM qs@ q JOIN sig@ s ON s.vec_id = q.query_id CROSS JOIN tpl t LEFT JOIN ch ON ch.query_id = q.query_id AND ch.table_id = s.table_id AND ch.probe_rank = t.probe_rank
GROUP BY q.query_id, s.table_id, t.probe_rank, {by}""")


CATALOGUE["m10b_probes_template"] = (lambda spark, sf: probe.by_template(lab(spark, sf, EMB).query_sigs, EMB.probes, EMB.family().w, EMB.depth), _template_sql())


@entry("d3_probes_udtf", oracle(EMB).sql("SELECT query_id, table_id, probe_rank, probe_key, score FROM probe@"))
def d3_probes_udtf(spark, sf_dir):
    x = lab(spark, sf_dir, EMB)
    probe.register(spark)
    x.query_sigs.createOrReplaceTempView("ann_queries")
    return spark.sql(f"SELECT vec_id AS query_id, table_id, p.* FROM ann_queries, LATERAL ann_probes(sig, resid, {EMB.probes}, {x.family.w}L) p")


# --- search --------------------------------------------------------------------------------------------------------
_KNN = "SELECT $kind, query_id, rank, vec_id, dist_sq FROM knn@ WHERE mode = '{}'"
CATALOGUE["m11_knn_adaptive"] = (both(lambda x: x.run("adaptive").results), both_sql(_KNN.format("adaptive")))
CATALOGUE["m11a_knn_prefix_any"] = (both(lambda x: x.run("prefix_any").results), both_sql(_KNN.format("prefix_any")))
CATALOGUE["b1_knn_fixed"] = (both(lambda x: x.run("fixed").results), both_sql(_KNN.format("fixed")))


def _single_sql(mode: str) -> str:
    return union([(f"'{k}'", replace(oracle(SETTINGS[k], f"_{k}"), probes=1)) for k in ("emb64", "text32")], _KNN.format(mode).replace("$kind", "$p AS kind"))


CATALOGUE["b2_knn_single"] = (both(lambda x: x.run("fixed", probes=1).results), _single_sql("fixed"))
CATALOGUE["m12_knn_adaptive_single"] = (both(lambda x: x.run("adaptive", probes=1).results), _single_sql("adaptive"))
for _kind in ("emb64", "text32"):
    CATALOGUE[f"b3_exact_{_kind}"] = (lambda spark, sf, s=SETTINGS[_kind]: search.exact(lab(spark, sf, s).vectors, lab(spark, sf, s).queries, s.k), oracle(SETTINGS[_kind]).sql("SELECT query_id, rank, vec_id, dist_sq FROM exact@"))
CATALOGUE["b3_exact_without_self"] = (
    lambda spark, sf: search.exact(lab(spark, sf, EMB).vectors, lab(spark, sf, EMB).queries, 20, False),
    oracle(EMB).sql("SELECT query_id, rank::INT AS rank, vec_id, dist_sq FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS rank FROM pair@ WHERE query_id <> vec_id) WHERE rank <= 20"),
)
_COST = "SELECT $kind, query_id, mode, probes, probes_empty, probes_skipped, buckets, pages, candidates, hits FROM cost@ WHERE mode IN ('adaptive', 'fixed')"
CATALOGUE["c6_probe_breakdown"] = (both(lambda x: x.cost("adaptive").unionByName(x.cost("fixed"))), both_sql(_COST))
CATALOGUE["m11b_skips"] = (both(lambda x: x.cost("adaptive").select("query_id", "probes_skipped", "probes_empty")), both_sql("SELECT $kind, query_id, probes_skipped, probes_empty FROM cost@ WHERE mode = 'adaptive'"))
CATALOGUE["m11_touched"] = (both(lambda x: x.run("adaptive").touched), both_sql("SELECT $kind, query_id, table_id, bucket_key, first_rank, n_pages FROM touch@ WHERE mode = 'adaptive'"))
CATALOGUE["m11e_budget"] = (
    lambda spark, sf: search.touch(lab(spark, sf, TEXT).run("adaptive").located, search.bucket_pages(lab(spark, sf, TEXT).directory, 8), 10),
    oracle(TEXT).sql("SELECT query_id, table_id, bucket_key, first_rank, n_pages FROM (SELECT *, sum(n_pages) OVER (PARTITION BY query_id ORDER BY first_rank, table_id, bucket_key ROWS UNBOUNDED PRECEDING) AS spent FROM touch@ WHERE mode = 'adaptive') WHERE spent <= 10"),
)
CATALOGUE["j9_radius"] = (lambda spark, sf: search.radius(lab(spark, sf, EMB).index, lab(spark, sf, EMB).queries, 1_200_000_000_000, EMB.probes, sequence="enumerate"), oracle(EMB).sql("SELECT query_id, vec_id, dist_sq FROM cand@ JOIN pair@ USING (query_id, vec_id) WHERE mode = 'adaptive' AND dist_sq <= 1200000000000"))

# --- measures ------------------------------------------------------------------------------------------------------
CATALOGUE["c1_pages"] = (both(lambda x: x.cost("adaptive").unionByName(x.cost("fixed")).groupBy("mode").agg(F.sum("pages").alias("pages"), F.count("*").alias("queries"))), both_sql("SELECT $kind, mode, sum(pages)::BIGINT AS pages, count(*) AS queries FROM cost@ WHERE mode <> 'prefix_any' GROUP BY mode"))
CATALOGUE["c5_candidates"] = (both(lambda x: x.cost("adaptive").unionByName(x.cost("fixed")).groupBy("mode").agg(F.sum("candidates").alias("candidates"))), both_sql("SELECT $kind, mode, sum(candidates)::BIGINT AS candidates FROM cost@ WHERE mode <> 'prefix_any' GROUP BY mode"))
_FA = "(SELECT sum(CASE WHEN mode = 'fixed' THEN pages ELSE 0 END)::BIGINT AS pf, sum(CASE WHEN mode = 'adaptive' THEN pages ELSE 0 END)::BIGINT AS pa, sum(CASE WHEN mode = 'fixed' THEN hits ELSE 0 END)::BIGINT AS hf, sum(CASE WHEN mode = 'adaptive' THEN hits ELSE 0 END)::BIGINT AS ha, sum(CASE WHEN mode = 'fixed' THEN candidates ELSE 0 END)::BIGINT AS cf, sum(CASE WHEN mode = 'adaptive' THEN candidates ELSE 0 END)::BIGINT AS ca FROM cost@)"
_compared = lambda x: measures.compare(x.cost("adaptive").unionByName(x.cost("fixed")), x.s.k)
CATALOGUE["c2_reduction"] = (both(lambda x: _compared(x).select("pages_fixed", "pages_adaptive", "io_reduction")), both_sql(f"SELECT $kind, pf AS pages_fixed, pa AS pages_adaptive, (pf - pa) / pf AS io_reduction FROM {_FA}"))
CATALOGUE["c2_reduction_per_query"] = (both(lambda x: x.cost("fixed").select("query_id", F.col("pages").alias("pages_fixed")).join(x.cost("adaptive").select("query_id", F.col("pages").alias("pages_adaptive")), "query_id")), both_sql("SELECT $kind, query_id, max(CASE WHEN mode = 'fixed' THEN pages END) AS pages_fixed, max(CASE WHEN mode = 'adaptive' THEN pages END) AS pages_adaptive FROM cost@ GROUP BY query_id"))
CATALOGUE["c3_recall"] = (both(lambda x: measures.recall(x.run("adaptive"), x.truth).unionByName(measures.recall(x.run("fixed"), x.truth))), both_sql("SELECT $kind, query_id, mode, 20::BIGINT AS k, hits, hits::DOUBLE / 20 AS recall FROM cost@ WHERE mode <> 'prefix_any'"))
CATALOGUE["c4_gain"] = (both(lambda x: _compared(x).select("hits_fixed", "hits_adaptive", "recall_gain_pts", "recall_gain_rel")), both_sql(f"SELECT $kind, hf AS hits_fixed, ha AS hits_adaptive, (ha - hf)::DOUBLE / ((SELECT count(*) FROM qs@) * 20) AS recall_gain_pts, (ha - hf)::DOUBLE / hf AS recall_gain_rel FROM {_FA}"))
CATALOGUE["c5_overhead"] = (both(lambda x: _compared(x).select("candidates_fixed", "candidates_adaptive", "candidate_overhead")), both_sql(f"SELECT $kind, cf AS candidates_fixed, ca AS candidates_adaptive, (ca - cf)::DOUBLE / cf AS candidate_overhead FROM {_FA}"))
CATALOGUE["c7_space"] = (
    both(lambda x: measures.space(x.index).withColumn("mode", F.lit("adaptive")).unionByName(measures.space(x.index.as_fixed()).withColumn("mode", F.lit("fixed")))),
    both_sql("""SELECT $kind, 'adaptive' AS mode, b.table_id, count(*) AS items, any_value(o.n)::BIGINT AS occupied, sum(n_vectors)::BIGINT AS vectors, sum(n_pages)::BIGINT AS pages FROM bkt@ b JOIN (SELECT table_id, count(*) AS n FROM dir@ GROUP BY table_id) o ON b.table_id = o.table_id GROUP BY b.table_id
UNION ALL SELECT $kind, 'fixed', table_id, count(*), count(*)::BIGINT, sum(n_full)::BIGINT, sum(ceil(n_full / 8))::BIGINT FROM fullc@ GROUP BY table_id"""),
)
CATALOGUE["c8_depths"] = (both(lambda x: measures.depths(x.index)), both_sql("SELECT $kind, depth, count(*) AS buckets, sum(n_vectors)::BIGINT AS vectors, (count(*) FILTER (WHERE n_pages > 1))::BIGINT AS overflowing FROM bkt@ GROUP BY depth"))
KINDS3 = ("emb64", "emb192", "text32")
CATALOGUE["c11_p1_violations"] = (
    both(lambda x: measures.p1_violations(x.cost("adaptive"), x.cost("fixed")).agg(F.count("*").alias("violations")).crossJoin(x.queries.agg(F.count("*").alias("queries"))), KINDS3),
    both_sql("SELECT $kind, count(*) FILTER (WHERE pa > pf) AS violations, count(*) AS queries FROM (SELECT query_id, max(CASE WHEN mode = 'fixed' THEN pages END) AS pf, max(CASE WHEN mode = 'adaptive' THEN pages END) AS pa FROM cost@ GROUP BY query_id)", KINDS3),
)
CATALOGUE["c12_p2_violations"] = (
    both(lambda x: measures.p2_totals(x.run("adaptive"), x.run("fixed")), KINDS3),
    both_sql("SELECT $kind, (SELECT count(*) FROM (SELECT query_id, vec_id FROM cand@ WHERE mode = 'fixed' EXCEPT ALL SELECT query_id, vec_id FROM cand@ WHERE mode = 'adaptive')) AS violations, (SELECT count(*) FROM cand@ WHERE mode = 'fixed') AS candidates", KINDS3),
)
CATALOGUE["c13_distance_ratio"] = (lambda spark, sf: measures.distance_ratio(lab(spark, sf, TEXT).run("adaptive"), lab(spark, sf, TEXT).truth), oracle(TEXT).sql("SELECT k.query_id, k.rank, k.dist_sq AS found_sq, e.dist_sq AS true_sq FROM knn@ k JOIN exact@ e ON k.query_id = e.query_id AND k.rank = e.rank WHERE mode = 'adaptive'"))
CATALOGUE["m15_within_eps"] = (
    lambda spark, sf: measures.within_eps(search.SearchRun("adaptive", None, None, None, None, lab(spark, sf, EMB).run("adaptive", include_self=False).results), search.exact(lab(spark, sf, EMB).vectors, lab(spark, sf, EMB).queries, 1, False), (11, 10)),
    oracle(EMB).sql(""", near AS (SELECT query_id, min(dist_sq) AS m FROM pair@ WHERE query_id <> vec_id GROUP BY query_id),
f AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS r FROM cand@ JOIN pair@ USING (query_id, vec_id) WHERE mode = 'adaptive' AND query_id <> vec_id)
SELECT f.query_id, count(*) AS answers, count(*) FILTER (WHERE dist_sq::HUGEINT * 100 <= m::HUGEINT * 121) AS inside FROM f JOIN near USING (query_id) WHERE r <= 20 GROUP BY f.query_id"""),
)
CATALOGUE["b7_packed_pages"] = (
    lambda spark, sf: measures.packed_pages(lab(spark, sf, TEXT).index, lab(spark, sf, TEXT).run("fixed").located),
    oracle(TEXT).sql(""", pk AS (SELECT table_id, sig_key, (sum(n_full) OVER (PARTITION BY table_id ORDER BY sig_key) - n_full)::BIGINT // 8 AS a, ((sum(n_full) OVER (PARTITION BY table_id ORDER BY sig_key))::BIGINT - 1) // 8 AS b FROM fullc@)
SELECT query_id, count(*) AS pages FROM (SELECT DISTINCT query_id, l.table_id, unnest(range(a, b + 1)) AS page FROM (SELECT DISTINCT query_id, table_id, bucket_key FROM loc@ WHERE mode = 'fixed') l JOIN pk ON pk.table_id = l.table_id AND pk.sig_key = l.bucket_key) GROUP BY query_id"""),
)
CATALOGUE["w5_recall_at_k"] = (lambda spark, sf: measures.recall_by_rank(lab(spark, sf, TEXT).run("adaptive"), lab(spark, sf, TEXT).truth), oracle(TEXT).sql("SELECT rank, (sum(n) OVER (ORDER BY rank))::BIGINT AS hits FROM (SELECT e.rank, count(k.vec_id) AS n FROM exact@ e LEFT JOIN (SELECT query_id, vec_id FROM knn@ WHERE mode = 'adaptive') k ON e.query_id = k.query_id AND e.vec_id = k.vec_id GROUP BY e.rank)"))
CATALOGUE["u2_found_exact"] = (lambda spark, sf: lab(spark, sf, EMB).truth.select("query_id", "vec_id").intersect(lab(spark, sf, EMB).run("adaptive").results.select("query_id", "vec_id")), oracle(EMB).sql("SELECT query_id, vec_id FROM exact@ INTERSECT SELECT query_id, vec_id FROM knn@ WHERE mode = 'adaptive'"))
CATALOGUE["g4_cost_cube"] = (
    lambda spark, sf: measures.cost_cube(None, lab(spark, sf, EMB).run("adaptive").touched).select("table_id", "depth", "buckets", "pages", F.col("level").cast("int").alias("level")),
    oracle(EMB).sql("SELECT table_id, (length(bucket_key) // 8)::INT AS depth, count(*) AS buckets, sum(n_pages)::BIGINT AS pages, grouping(table_id, (length(bucket_key) // 8)::INT)::INT AS level FROM touch@ WHERE mode = 'adaptive' GROUP BY CUBE (table_id, (length(bucket_key) // 8)::INT)"),
)

# --- sweeps --------------------------------------------------------------------------------------------------------
_SUMMARY = """, rows AS ({rows}),
per AS (SELECT param, query_id, max(CASE WHEN mode = 'fixed' THEN pages END) AS pf, max(CASE WHEN mode = 'adaptive' THEN pages END) AS pa, max(CASE WHEN mode = 'fixed' THEN hits END) AS hf, max(CASE WHEN mode = 'adaptive' THEN hits END) AS ha, max(CASE WHEN mode = 'fixed' THEN candidates END) AS cf, max(CASE WHEN mode = 'adaptive' THEN candidates END) AS ca FROM rows GROUP BY param, query_id),
broken AS (SELECT param, count(*) FILTER (WHERE pa > pf) AS p1_violations, count(*) FILTER (WHERE ha < hf OR ca < cf) AS p2_violations FROM per GROUP BY param),
s AS (SELECT param, mode, count(*) AS queries, sum(pages)::BIGINT AS pages, sum(candidates)::BIGINT AS candidates, sum(hits)::BIGINT AS hits FROM rows GROUP BY param, mode),
f AS (SELECT param, pages AS fp, hits AS fh FROM s WHERE mode = 'fixed')
SELECT s.param::INT AS param, s.mode, queries, pages, candidates, hits, pages::DOUBLE / queries AS avg_pages, hits::DOUBLE / (queries * 20) AS avg_recall, candidates::DOUBLE / queries AS avg_candidates,
  (fp - pages)::DOUBLE / fp AS io_reduction, (hits - fh)::DOUBLE / (queries * 20) AS recall_gain_pts, (hits - fh)::DOUBLE / fh AS recall_gain_rel, p1_violations, p2_violations
FROM s JOIN f USING (param) JOIN broken USING (param)"""
_ROWS = "SELECT $p AS param, mode, query_id, pages, candidates, hits FROM cost@ WHERE mode <> 'prefix_any'"


def _sweep_sql(points: list[tuple[int, Oracle]], tail: str = _SUMMARY) -> str:
    rows = " UNION ALL ".join(o._n(_ROWS.replace("$p", str(p))) for p, o in points)
    return "WITH " + ",\n".join(o.parts() for _, o in points) + tail.replace("{rows}", rows)


def _points(s: Setting, name: str, values: list[int]) -> list[tuple[int, Oracle]]:
    out = []
    for v in values:
        o = oracle(replace(s, **{name: v}) if name not in ("depth", "tables") else s, f"_{v}")
        if name in ("depth", "tables"):
            o = replace(o, family=s.family().part(**{name: v}))
        out.append((v, o))
    return out


_M, _L, _T = [3, 4, 5, 6], [1, 2], [10, 40, 70, 100]
_SMALL_T, _CAPS = [4, 8, 14, 20], [4, 8, 16]
_swept = lambda s, rows: workloads.summary(rows, s.k)


def _by_depth(s: Setting, values):
    return lambda spark, sf: _swept(s, workloads.sweep_functions(lab(spark, sf, s), spark, values, lambda sigs, m: probe.sequence(sigs, s.probes, s.family().w, m, s.sequence)))


CATALOGUE["x1_sweep_m_text"] = (_by_depth(TEXT, _M), _sweep_sql(_points(TEXT, "depth", _M)))
CATALOGUE["x2_sweep_m_emb"] = (_by_depth(WIDE, [2, 3, 4]), _sweep_sql(_points(WIDE, "depth", [2, 3, 4])))
CATALOGUE["x3_sweep_l_text"] = (lambda spark, sf: _swept(TEXT, workloads.sweep_tables(lab(spark, sf, TEXT), spark, _L)), _sweep_sql(_points(TEXT, "tables", _L)))
CATALOGUE["x4_sweep_l_emb"] = (lambda spark, sf: _swept(WIDE, workloads.sweep_tables(lab(spark, sf, WIDE), spark, _L)), _sweep_sql(_points(WIDE, "tables", _L)))
CATALOGUE["x5_sweep_t_text"] = (lambda spark, sf: _swept(TEXT, workloads.sweep_probes(lab(spark, sf, TEXT), spark, _T)), _sweep_sql(_points(TEXT, "probes", _T)))
CATALOGUE["x6_sweep_t_emb"] = (lambda spark, sf: _swept(WIDE, workloads.sweep_probes(lab(spark, sf, WIDE), spark, _SMALL_T)), _sweep_sql(_points(WIDE, "probes", _SMALL_T)))
CATALOGUE["x13_sweep_capacity"] = (lambda spark, sf: _swept(TEXT, workloads.sweep_capacity(lab(spark, sf, TEXT), spark, _CAPS)), _sweep_sql(_points(TEXT, "capacity", _CAPS)))
_WIDTHS = [20, 50, 100]


def x14_sweep_width(spark, sf_dir):
    out = None
    for w in _WIDTHS:
        s = replace(TEXT, width=w / 1000)
        rows = scratch.write(workloads.sweep_probes(lab(spark, sf_dir, s), spark, [TEXT.probes]).withColumn("param", F.lit(w)), "points")  # a plan a width
        out = rows if out is None else out.unionByName(rows)
    return _swept(TEXT, out)


CATALOGUE["x14_sweep_width"] = (x14_sweep_width, _sweep_sql([(w, oracle(replace(TEXT, width=w / 1000), f"_{w}")) for w in _WIDTHS]))
_LEAST = """, rows AS ({rows}), s AS (SELECT param, mode, count(*) AS queries, sum(hits)::BIGINT AS hits FROM rows GROUP BY param, mode)
SELECT mode, min(CASE WHEN hits * 100 >= queries * 20 * $target THEN param END)::INT AS param FROM s GROUP BY mode"""
CATALOGUE["c9_tables_for_recall"] = (lambda spark, sf: measures.smallest_for(_swept(TEXT, workloads.sweep_tables(lab(spark, sf, TEXT), spark, _L)), (80, 100), 20), _sweep_sql(_points(TEXT, "tables", _L), _LEAST.replace("$target", "80")))
CATALOGUE["c10_probes_for_recall"] = (lambda spark, sf: measures.smallest_for(_swept(TEXT, workloads.sweep_probes(lab(spark, sf, TEXT), spark, _T)), (80, 100), 20), _sweep_sql(_points(TEXT, "probes", _T), _LEAST.replace("$target", "80")))
CATALOGUE["x11_single_probe"] = (lambda spark, sf: _swept(TEXT, workloads.sweep_probes(lab(spark, sf, TEXT), spark, [1])), _sweep_sql(_points(TEXT, "probes", [1])))
CATALOGUE["x12_prefix_any"] = (
    both(lambda x: x.cost("prefix_any").agg(F.sum("pages").alias("pages"), F.sum("candidates").alias("candidates"), F.sum("hits").alias("hits"))),
    both_sql("SELECT $kind, sum(pages)::BIGINT AS pages, sum(candidates)::BIGINT AS candidates, sum(hits)::BIGINT AS hits FROM cost@ WHERE mode = 'prefix_any'"),
)
# Single-probe search needs many tables for the recall that few tables reach with probing.
MANY = replace(EMB, tables=30, probes=1)
CATALOGUE["x11_single_probe_tables"] = (lambda spark, sf: _swept(MANY, workloads.sweep_tables(lab(spark, sf, MANY), spark, [2, 10, 30])), _sweep_sql(_points(MANY, "tables", [2, 10, 30])))
# Data grown by noise, as before every experiment of the paper.
GROWN = replace(TEXT, kind="noise32")
CATALOGUE["x7_noise_sweep_m"] = (_by_depth(GROWN, [4, 6]), _sweep_sql(_points(GROWN, "depth", [4, 6])))
CATALOGUE["x7_noise_sweep_l"] = (lambda spark, sf: _swept(GROWN, workloads.sweep_tables(lab(spark, sf, GROWN), spark, _L)), _sweep_sql(_points(GROWN, "tables", _L)))
CATALOGUE["x7_noise_sweep_t"] = (lambda spark, sf: _swept(GROWN, workloads.sweep_probes(lab(spark, sf, GROWN), spark, _T)), _sweep_sql(_points(GROWN, "probes", _T)))


def x12_sequences(spark, sf_dir):
    """Pages, candidates and hits of both indexes by probing sequence, at equal probes."""
    x, out = lab(spark, sf_dir, EMB), None
    for kind in ("enumerate", "stepwise", "template"):
        frame = probe.sequence(x.query_sigs, x.s.probes, x.family.w, x.depth, kind)
        rows = workloads.sweep_sequence(x, spark, frame).withColumn("sequence", F.lit(kind))
        out = rows if out is None else out.unionByName(rows)
    return out.groupBy("sequence", "mode").agg(*[F.sum(c).alias(c) for c in ("pages", "candidates", "hits")])


def _sequences_sql() -> str:
    """The oracle's cost over three probe lists; the template's is its query's text."""
    def of(kind: str, probes: str) -> str:
        o = replace(oracle(EMB), tag=f"_{kind}")
        text = o.parts().replace(f"probe_{kind} AS MATERIALIZED (", f"probe0_{kind} AS (", 1)
        return text.replace(f"loc_{kind} AS MATERIALIZED (", f"probe_{kind} AS MATERIALIZED ({probes}),\nloc_{kind} AS MATERIALIZED (", 1)

    head, _, tail = _template_sql().partition("near AS (")
    tail = ("near AS (" + tail).replace("sig ", "sig_template ").replace("qs ", "qs_template ")
    parts, _, select = tail.rpartition("\nSELECT q.query_id")
    texts = [of("enumerate", "SELECT * FROM probe0_enumerate"), of("stepwise", "SELECT * FROM stepwise_stepwise"), of("template", "WITH " + parts + "\nSELECT q.query_id" + select)]
    rows = " UNION ALL ".join(f"SELECT '{k}' AS sequence, * FROM cost_{k} WHERE mode <> 'prefix_any'" for k in ("enumerate", "stepwise", "template"))
    return "WITH " + ",\n".join(texts) + f"\nSELECT sequence, mode, sum(pages)::BIGINT AS pages, sum(candidates)::BIGINT AS candidates, sum(hits)::BIGINT AS hits FROM ({rows}) GROUP BY sequence, mode"


CATALOGUE["x12_sequences"] = (x12_sequences, _sequences_sql())
# Fifty copies of every tenth text share its full-depth bucket: overflow pages.
_DUPLICATES = f"(SELECT vec_id, v FROM {vectors_sql('text32')} UNION ALL SELECT vec_id + 1000000000 * c AS vec_id, v FROM {vectors_sql('text32')}, (SELECT unnest(range(1, 50)) AS c) WHERE vec_id % 10 = 0)"


def x15_duplicates(spark, sf_dir):
    x = lab(spark, sf_dir, TEXT)
    copies = x.sigs.where("vec_id % 10 = 0").withColumn("c", F.explode(F.sequence(F.lit(1), F.lit(49)))).select("table_id", "sig_key", (F.col("vec_id") + F.col("c").cast("bigint") * 1000000000).alias("vec_id"))
    sigs = x.sigs.select("table_id", "sig_key", "vec_id").unionByName(copies)
    return _bucket_rows(build.by_counts(sigs, x.depth, x.capacity), x.capacity)


CATALOGUE["x15_duplicates"] = (x15_duplicates, replace(oracle(TEXT), vectors=_DUPLICATES).sql("SELECT table_id, bucket_key, depth, n_vectors, n_pages FROM bkt@"))


# --- applications --------------------------------------------------------------------------------------------------
def x16_contamination(spark, sf_dir):
    """Benchmark texts as foreign queries: their three nearest documents among the candidates."""
    x = lab(spark, sf_dir, TEXT)
    q = scratch.write(src.text32(spark, sf_dir, "benchmark", "item_id").select(F.col("vec_id").alias("query_id"), "vq"), "foreign")
    return search.knn(x.index, q, 3, TEXT.probes, "adaptive", "enumerate").results


def _foreign_sql() -> str:
    o = oracle(TEXT)
    v = f"(SELECT vec_id, v FROM {vectors_sql('text32')} UNION ALL SELECT vec_id + 2000000000, v FROM {histogram_sql('benchmark', 'item_id', 'text')})"
    o = replace(o, vectors=v)
    text = o.sql("""SELECT query_id - 2000000000 AS query_id, rank::INT AS rank, vec_id, dist_sq FROM (
  SELECT query_id, vec_id, dist_sq, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS rank FROM cand@ JOIN pair@ USING (query_id, vec_id) WHERE mode = 'adaptive' AND vec_id < 2000000000) WHERE rank <= 3""")
    # Only documents are indexed; only the benchmark asks.
    text = text.replace("fullc AS (SELECT table_id, sig_key, count(*) AS n_full FROM sig GROUP", "fullc AS (SELECT table_id, sig_key, count(*) AS n_full FROM sig WHERE vec_id < 2000000000 GROUP")
    return text.replace("WHERE vec_id % 50 = 0", "WHERE vec_id >= 2000000000")


CATALOGUE["x16_contamination"] = (x16_contamination, _foreign_sql())
_VOTE = "SELECT label, predicted, count(*) AS n FROM (SELECT k.query_id, any_value(own.{c}) AS label, first(e.{c} ORDER BY e.n DESC, e.{c}) AS predicted FROM knn@ k JOIN {t} own ON own.{i} = k.query_id JOIN (SELECT query_id, {c}, count(*) AS n FROM knn@ JOIN {t} ON {i} = vec_id WHERE mode = 'adaptive' AND vec_id <> query_id GROUP BY query_id, {c}) e ON e.query_id = k.query_id WHERE mode = 'adaptive' GROUP BY k.query_id) GROUP BY label, predicted"


def _vote(table: str, key: str, column: str, s: Setting):
    def run(spark, sf_dir):
        x = lab(spark, sf_dir, s)
        labels = src.read(spark, sf_dir, table).select(F.col(key).alias("vec_id"), F.col(column).alias("label"))
        votes = x.run("adaptive").results.where("vec_id <> query_id").join(labels, "vec_id").groupBy("query_id", "label").agg(F.count("*").alias("n"))
        won = votes.groupBy("query_id").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("predicted"))
        own = labels.withColumnRenamed("vec_id", "query_id")
        return won.join(own, "query_id").groupBy("label", "predicted").agg(F.count("*").alias("n"))

    return run


CATALOGUE["x17_label_vote"] = (_vote("embeddings", "vec_id", "label", EMB), oracle(EMB).sql(_VOTE.format(c="label", t="embeddings", i="vec_id").replace("ON vec_id = vec_id", "USING (vec_id)")))
CATALOGUE["x17_quality_vote"] = (_vote("labels", "doc_id", "quality", TEXT), oracle(TEXT).sql(_VOTE.format(c="quality", t="labels", i="doc_id")))


@entry("x18_filtered_nation", f"""WITH v AS (SELECT * FROM {vectors_sql('customer')}), a AS (SELECT v.* FROM v JOIN nation ON n_nationkey = nation JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA'),
d AS (SELECT q.vec_id AS query_id, a.vec_id, list_sum([(q.v[i] - a.v[i]) * (q.v[i] - a.v[i]) FOR i IN range(1, 7)])::BIGINT AS dist_sq FROM v q, a WHERE q.vec_id % 50 = 0)
SELECT query_id, rank::INT AS rank, vec_id, dist_sq FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS rank FROM d) WHERE rank <= 5""")
def x18_filtered_nation(spark, sf_dir):
    """The five customers of a region nearest to each stated one (ids divisible by 50)."""
    v = src.customer(spark, sf_dir)
    nations = src.read(spark, sf_dir, "nation").join(src.read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).where("r_name = 'ASIA'").select(F.col("n_nationkey").alias("nation"))
    return search.exact(v.join(F.broadcast(nations), "nation"), v.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), "vq"), 5)  # 25 nations at most


CUSTOMERS = Setting("customer", 2, 3, 0.6, 20, 27)
_IN_ASIA = "nation IN (SELECT n_nationkey FROM nation JOIN region ON r_regionkey = n_regionkey WHERE r_name = 'ASIA')"


def x18_filtered_knn(spark, sf_dir):
    """The same by an index over all customers, whose candidates are filtered."""
    nations = src.read(spark, sf_dir, "nation").join(src.read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey")).where("r_name = 'ASIA'").select("n_nationkey").collect()  # 25 at most
    x = lab(spark, sf_dir, CUSTOMERS)
    return search.knn(x.index, x.queries, x.s.k, x.s.probes, keep=F.col("nation").isin([r[0] for r in nations]), probe_frame=x.probes).results


CATALOGUE["x18_filtered_knn"] = (
    x18_filtered_knn,
    oracle(CUSTOMERS).sql(f"""SELECT query_id, rank::INT AS rank, vec_id, dist_sq FROM (
  SELECT query_id, vec_id, dist_sq, row_number() OVER (PARTITION BY query_id ORDER BY dist_sq, vec_id) AS rank
  FROM cand@ JOIN pair@ USING (query_id, vec_id) WHERE mode = 'adaptive' AND vec_id IN (SELECT vec_id FROM vec@ WHERE {_IN_ASIA})) WHERE rank <= 20"""),
)

CATALOGUE["x19_text_self_join"] = (
    lambda spark, sf: search.self_join(lab(spark, sf, TEXT).index, 50_000_000),
    oracle(TEXT).sql(""", hd AS (SELECT vec_id, min(vec_id) OVER (PARTITION BY v) AS head FROM vec@),
hh AS (SELECT h.* FROM held@ h JOIN hd ON h.vec_id = hd.vec_id WHERE mode = 'adaptive' AND h.vec_id = head),
pr AS (SELECT DISTINCT a.vec_id AS id_a, b.vec_id AS id_b FROM hh a JOIN hh b ON a.table_id = b.table_id AND a.bucket_key = b.bucket_key AND a.vec_id < b.vec_id)
SELECT head AS id_a, vec_id AS id_b, 0::BIGINT AS dist_sq FROM hd WHERE vec_id > head UNION ALL
SELECT id_a, id_b, sum((x.x - y.x) * (x.x - y.x))::BIGINT AS dist_sq FROM pr JOIN elem@ x ON x.vec_id = id_a JOIN elem@ y ON y.vec_id = id_b AND x.pos = y.pos GROUP BY id_a, id_b HAVING sum((x.x - y.x) * (x.x - y.x)) <= 50000000"""),
)

# --- operators around ----------------------------------------------------------------------------------------------
CATALOGUE["p3_validate"] = (lambda spark, sf: search.validate(lab(spark, sf, EMB).vectors, 64).agg(F.count("vq").alias("n")), "SELECT count(*) AS n FROM embeddings")
CATALOGUE["p4_query_sample"] = (both(lambda x: x.queries.select("query_id")), both_sql("SELECT $kind, query_id FROM qs@"))
CATALOGUE["f3_distances"] = (
    lambda spark, sf: lab(spark, sf, EMB).queries.alias("a").join(lab(spark, sf, EMB).queries.alias("b"), F.col("a.query_id") < F.col("b.query_id")).select(F.col("a.query_id").alias("id_a"), F.col("b.query_id").alias("id_b"), distance.l2_squared(F.col("a.vq"), F.col("b.vq")).alias("l2"), distance.l1(F.col("a.vq"), F.col("b.vq")).alias("l1"), distance.dot(F.col("a.vq"), F.col("b.vq")).alias("dot")),
    oracle(EMB).sql("SELECT a.query_id AS id_a, b.query_id AS id_b, sum((x.x - y.x) * (x.x - y.x))::BIGINT AS l2, sum(abs(x.x - y.x))::BIGINT AS l1, sum(x.x * y.x)::BIGINT AS dot FROM qs@ a JOIN qs@ b ON a.query_id < b.query_id JOIN elem@ x ON x.vec_id = a.query_id JOIN elem@ y ON y.vec_id = b.query_id AND x.pos = y.pos GROUP BY a.query_id, b.query_id"),
)


@entry("f5_event_windows", "SELECT user_id, strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, count(*) AS n, count(DISTINCT event_type) AS types FROM events GROUP BY user_id, day")
def f5_event_windows(spark, sf_dir):
    e = src.read(spark, sf_dir, "events")
    return e.groupBy("user_id", F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day")).agg(F.count("*").alias("n"), F.count_distinct("event_type").alias("types"))


@entry("j8_event_interval", "SELECT a.event_id AS id_a, b.event_id AS id_b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
def j8_event_interval(spark, sf_dir):
    e = src.read(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    a, b = e.alias("a"), e.alias("b")
    near = (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 6 HOURS"))
    return a.join(b, near).select(F.col("a.event_id").alias("id_a"), F.col("b.event_id").alias("id_b"))


@entry("q1_subqueries", "SELECT c_custkey, c_acctbal FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)")
def q1_subqueries(spark, sf_dir):
    for t in ("customer", "orders", "nation"):
        src.read(spark, sf_dir, t).createOrReplaceTempView(f"ann_{t}")
    return spark.sql("SELECT c_custkey, c_acctbal FROM ann_customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM ann_customer d WHERE d.c_nationkey = c.c_nationkey) AND EXISTS (SELECT 1 FROM ann_orders WHERE o_custkey = c_custkey) AND c_nationkey IN (SELECT n_nationkey FROM ann_nation WHERE n_regionkey = 2)")


@entry("f6_event_props", """SELECT event_type, k AS name, count(*) AS n, count(DISTINCT json_extract_string(props, '$.' || k)) AS n_values, min(json_extract_string(props, '$.' || k)) AS least
FROM (SELECT event_type, props, unnest(json_keys(props)) AS k FROM events WHERE props IS NOT NULL) GROUP BY event_type, k""")
def f6_event_props(spark, sf_dir):
    """Names and values in the events' JSON properties."""
    e = src.read(spark, sf_dir, "events").where("props is not null")
    rows = e.select("event_type", F.explode(F.from_json("props", "map<string, string>")).alias("name", "value"))
    return rows.groupBy("event_type", "name").agg(F.count("*").alias("n"), F.count_distinct("value").alias("n_values"), F.min("value").alias("least"))


def g6_sketch_sizes(spark, sf_dir):
    from annlake.operators import sizing

    return sizing.sketches(lab(spark, sf_dir, TEXT).sigs, TEXT.depth)


def s_storage_roundtrip(spark, sf_dir):
    """Buckets of an index that was stored and read again."""
    import uuid

    from annlake.operators import storage

    x = lab(spark, sf_dir, EMB)
    path = storage.save(x.index, f"{scratch.shared_dir(spark)}/index-{uuid.uuid4().hex}")
    return _bucket_rows(storage.load(spark, path).directory, EMB.capacity)


def _stored(spark, sf_dir):
    import uuid

    from annlake.operators import storage

    x = lab(spark, sf_dir, EMB)
    path = storage.save(x.index, f"{scratch.shared_dir(spark)}/index-{uuid.uuid4().hex}")
    return path, storage.knn_stored(spark, path, x.queries, x.s.k, x.s.probes, "enumerate")


def c14_physical_reads(spark, sf_dir):
    """Files and pages of a stored index, and how many of them a search read."""
    from annlake.operators import storage

    return storage.physical_reads(spark, *_stored(spark, sf_dir))


CATALOGUE["m11_knn_stored"] = (lambda spark, sf: _stored(spark, sf)[1].results, oracle(EMB).sql("SELECT query_id, rank, vec_id, dist_sq FROM knn@ WHERE mode = 'adaptive'"))
CATALOGUE["c14_physical_reads"] = (c14_physical_reads, None)
CATALOGUE["g6_sketch_sizes"] = (g6_sketch_sizes, None)
CATALOGUE["s_storage_roundtrip"] = (s_storage_roundtrip, oracle(EMB).sql("SELECT table_id, bucket_key, depth, n_vectors, n_pages FROM bkt@"))


def b5_spark_brp(spark, sf_dir):
    from annlake.operators import baselines

    x = lab(spark, sf_dir, TEXT)
    return baselines.mllib_brp(x.vectors, x.queries, 20, 0.05, 3, 0.05)


def m9a_stream_insert(spark, sf_dir):
    """Vectors streamed in from files, one a micro-batch: the buckets equal the bulk build's."""
    import uuid

    from annlake.streaming import inserts

    x = lab(spark, sf_dir, EMB)
    base = f"{scratch.shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    x.vectors.select("vec_id", "vq").repartition(3).write.parquet(f"{base}/in")
    stream = spark.readStream.schema("vec_id bigint, vq array<bigint>").option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    inserts.insert_stream(stream, x.family, x.index.params, f"{base}/checkpoint", f"{base}/out").awaitTermination()
    return _bucket_rows(inserts.current(spark, x.family, x.index.params, f"{base}/out").directory, EMB.capacity)


def t1_stream_windows(spark, sf_dir):
    """Daily features of a file stream, through the watermark, into a table."""
    import uuid

    from annlake.streaming import inserts

    base = f"{scratch.shared_dir(spark)}/features-{uuid.uuid4().hex}"
    events = src.read(spark, sf_dir, "events")
    events.write.parquet(f"{base}/in")
    stream = spark.readStream.schema(events.schema).parquet(f"{base}/in")
    out = inserts.features(stream)
    out.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/checkpoint").outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(out.schema).parquet(f"{base}/out")


CATALOGUE["b5_spark_brp"] = (b5_spark_brp, None)
CATALOGUE["m9a_stream_insert"] = (m9a_stream_insert, oracle(EMB).sql("SELECT table_id, bucket_key, depth, n_vectors, n_pages FROM bkt@"))
CATALOGUE["t1_stream_windows"] = (t1_stream_windows, None)
EXAMPLE = Setting("emb64", 1, examples.DEPTH, 0.8, examples.CAPACITY, examples.SIX)
CATALOGUE["x10_example_fig3"] = (lambda spark, sf: examples.reads(lab(spark, sf, EXAMPLE), examples.SIX), examples.reads_sql(oracle(EXAMPLE)))
CATALOGUE["x10_example_fig5"] = (lambda spark, sf: examples.buckets(lab(spark, sf, EXAMPLE)), examples.buckets_sql(oracle(EXAMPLE)))
CATALOGUE["x10_example_search"] = (lambda spark, sf: examples.reads(lab(spark, sf, EXAMPLE), examples.THREE), examples.reads_sql(oracle(replace(EXAMPLE, probes=examples.THREE))))
