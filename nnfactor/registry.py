"""All queries of the factorization engine by name, and the SQL that gives the same rows.

Models run on small integer starts; what is exact in double arithmetic is
compared as it is, everything after the first division is rounded to 6 places.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame, SparkSession, functions as F

from nnfactor.operators import analysis, baselines, models, multiply as mm, relational
from nnfactor.plans import chain, engine, kernels
from nnfactor.plans.sql import Script
from nnfactor.session import checkpoint
from nnfactor.sources import synthetic, tables as t, text
from nnfactor.streaming import windows

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
K = 2


def add(name: str, query, sql: str | None) -> None:
    QUERIES[name] = query
    if sql:
        ORACLE_SQL[name] = sql


def load(spark: SparkSession, sf_dir: str, matrix: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    m = t.MATRICES[matrix]
    return m.build(spark, sf_dir), m.rows(spark, sf_dir), m.cols(spark, sf_dir)


def script(matrix: str, k: int = K) -> tuple[Script, str, str, str]:
    """A script with the matrix's cells and ids as its first tables."""
    m, s = t.MATRICES[matrix], Script(k)
    return s, s.table(m.sql, "x"), s.table(m.rows_sql, "rows"), s.table(m.cols_sql, "cols")


def rounded(v: DataFrame) -> DataFrame:
    return v.select(*(F.round(c, 6).alias(c) if v.schema[c].dataType.simpleString() == "double" else c for c in v.columns))


def _factor(name: str, places: int | None, k: int = K) -> str:
    return f"select id, {', '.join(f'round(f{c}, {places}) f{c}' if places else f'f{c}' for c in range(k))} from {name}"


def _small(name: str, places: int | None, k: int = K) -> str:
    cells = [f"c{p}_{q}" for p in range(k) for q in range(k)]
    return f"select {', '.join(f'round({c}, {places}) {c}' if places else c for c in cells)} from {name}"


def model_query(name: str, matrix: str, step, places: int | None, small: bool = False, k: int = K, **options) -> None:
    """A query whose step(ops, x, rows, cols) gives a factor or a small matrix, in Spark and as SQL."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = step(models.Frames(k, **options), *load(spark, sf_dir, matrix))
        return rounded(out) if places else out

    s, x, rows, cols = script(matrix, k)
    add(name, run, s.text((_small if small else _factor)(step(s, x, rows, cols), places, k)))


# --- matrices -------------------------------------------------------------------------------------------------------

for _name, _m in t.MATRICES.items():
    add(f"mat_{_name}", _m.build, _m.sql)
for _name, _build in (("doc_term", text.doc_words), ("conv_term", text.conv_words), ("page_term", text.page_words), ("item_term", text.item_words)):
    add(f"mat_{_name}", _build, text.WORD_SQL[_name])
add("mat_vocab_top", lambda spark, d: text.vocabulary(text.doc_words(spark, d)), text.VOCAB_SQL)


def describe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows, columns, nonzeros and density of each matrix."""
    out = None
    for name in t.MATRICES:
        x, rows, cols = load(spark, sf_dir, name)
        one = x.agg(F.count("*").alias("nnz")).crossJoin(rows.agg(F.count("*").alias("m"))).crossJoin(cols.agg(F.count("*").alias("n")))
        one = one.select(F.lit(name).alias("matrix"), "m", "n", "nnz", F.round(F.col("nnz") / (F.col("m") * F.col("n")), 9).alias("density"))
        out = one if out is None else out.unionByName(one)
    return out


add(
    "mat_describe",
    describe,
    " union all ".join(f"select '{n}' matrix, m, n, nnz, round(nnz / (m * n), 9) density from (select count(*) nnz from ({m.sql})), (select count(*) m from ({m.rows_sql})), (select count(*) n from ({m.cols_sql}))" for n, m in t.MATRICES.items()),
)
_OP, _SP, _CP, _NB = (t.MATRICES[n].sql for n in ("order_part", "supp_part", "cust_part", "nation_brand"))
add("mat_transpose", lambda spark, d: t.order_part(spark, d).select(F.col("j").alias("i"), F.col("i").alias("j"), "v"), f"select j i, i j, v from ({_OP})")
add(
    "mat_validate",
    lambda spark, d: baselines.faults(t.read(spark, d, "embeddings").select(F.col("vec_id").alias("i"), F.posexplode("embedding").alias("j", "v")).select("i", F.col("j").cast("bigint").alias("j"), F.col("v").cast("double").alias("v"))),
    """with c as (select vec_id i, unnest(range(len(embedding))) j, cast(unnest(embedding) as double) v from embeddings)
select count(*) cells, count(*) filter (v is null or i is null or j is null) nulls, count(*) filter (v < 0) negative, count(*) filter (isnan(v) or isinf(v)) not_finite,
  (select count(*) from (select i, j from c group by i, j having count(*) > 1)) repeated from c""",
)
add("mat_empty_rows", relational.anti, relational.QUERIES["op_anti"][1])
add("synth_matrix", lambda spark, d: synthetic.sparse_matrix(spark, 1000, 128, 2**-4), synthetic.sparse_matrix_sql(1000, 128, 2**-4))

# --- products -------------------------------------------------------------------------------------------------------

_T = "(select j i, i j, v from ({}))"


def _product(a: str, b: str) -> str:
    return f"select a.i i, b.j j, sum(a.v * b.v) v from ({a}) a join ({b}) b on a.j = b.i group by 1, 2"


def _flip(x: DataFrame) -> DataFrame:
    return x.select(F.col("j").alias("i"), F.col("i").alias("j"), "v")


add("mm_inner_product", lambda spark, d: mm.inner_product(t.nation_brand(spark, d), _flip(t.nation_brand(spark, d))), _product(_NB, f"select j i, i j, v from ({_NB})"))
add("mm_outer_merge_sparse", lambda spark, d: mm.outer_merge_sparse(_flip(t.nation_brand(spark, d)), t.nation_brand(spark, d)), _product(f"select j i, i j, v from ({_NB})", _NB))
add("mm_self_gram_sparse", lambda spark, d: mm.self_gram_sparse(t.nation_brand(spark, d)), _product(f"select j i, i j, v from ({_NB})", _NB))
model_query("mm_share_right", "supp_part", lambda o, x, r, c: o.right(o.start("G", c), o.small("S", r)), None)
model_query("mm_share_right_sparse", "supp_part", lambda o, x, r, c: o.merge(x, o.start("G", c), "j", "i", "XG"), None, share=("XG",))
model_query("mm_outer_merge_row", "supp_part", lambda o, x, r, c: o.merge(x, o.start("F", r), "i", "j", "XtF"), None)
model_query("mm_cross_gram", "supp_part", lambda o, x, r, c: o.cross(o.start("G", c), o.start("W", c)), None, small=True)
model_query("mm_self_gram", "supp_part", lambda o, x, r, c: o.gram(o.start("G", c)), None, small=True)
_s, _x, _rows, _cols = script("supp_part")
_v = _s.merge(_x, _s.start("F", _rows), "i", "j")
add(
    "mm_outer_merge_col",
    lambda spark, d: mm.outer_merge_columns(t.supp_part(spark, d), models.Frames(K).start("F", t.MATRICES["supp_part"].rows(spark, d)), "i", "j"),
    _s.text(" union all ".join(f"select id, cast({c} as bigint) c, f{c} v from {_v}" for c in range(K))),
)


def _local_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, rows, _ = load(spark, sf_dir, "supp_part")
    return kernels.to_wide(kernels.local_merge(x, kernels.to_array(models.Frames(K).start("F", rows)), "i", "j", K), K)


add("mm_local_merge", _local_merge, ORACLE_SQL["mm_outer_merge_row"])

# --- two factors ----------------------------------------------------------------------------------------------------


def cycles(ops, model: str, x, rows, cols, n: int, **options):
    """Cycles as they are written out in operators.models; queries fit with the engine, the SQL and single updates use these."""
    state = models.start_state(ops, model, rows, cols)
    for _ in range(n):
        state = models.CYCLES[model](ops, x, state, **options)
    return state


def fitted(model: str, x, rows, cols, n: int, k: int = K, errors: bool = False) -> engine.Fitted:
    return engine.fit(x, rows, cols, engine.FitConfig(model=model, k=k, max_iter=n, tol=0, check_every=int(errors)))


def fit_query(name: str, matrix: str, model: str, n: int, side: str, k: int = K, **options) -> None:
    """A factor after n cycles of the engine; its SQL runs the written-out cycles."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = fitted(model, *load(spark, sf_dir, matrix), n, k).factors[side]
        return rounded(kernels.to_wide(v, k) if k > engine.WIDE else v)

    s, x, rows, cols = script(matrix, k)
    add(name, run, s.text((_small if side == "S" else _factor)(cycles(s, model, x, rows, cols, n, **options)[side], 6, k)))


def _two(o, r, c):
    return o.start("F", r), o.start("G", c)


model_query("nmf_num_g", "order_part", lambda o, x, r, c: o.merge(x, o.start("F", r), "i", "j", "XtF"), None)
model_query("nmf_den_g", "order_part", lambda o, x, r, c: o.right(o.start("G", c), o.gram(o.start("F", r))), None)
model_query("nmf_update_g", "supp_part", lambda o, x, r, c: models.two_factor_g(o, x, *_two(o, r, c)), 6)
model_query("nmf_update_f", "supp_part", lambda o, x, r, c: cycles(o, "two_factor", x, r, c, 1)["F"], 6)
model_query("nmf_update_f_order_part", "order_part", lambda o, x, r, c: cycles(o, "two_factor", x, r, c, 1)["F"], 6)
fit_query("nmf_fit_3", "supp_part", "two_factor", 3, "G")
fit_query("nmf_fit_k16", "supp_part", "two_factor", 2, "F", 16)
add(
    "nmf_den_g_left_first",
    lambda spark, d: baselines.denominator_left_first(*(models.Frames(K).start(n, ids) for n, ids in zip("FG", load(spark, d, "supp_part")[1:], strict=True))),
    (lambda s, x, r, c: s.text(_factor(s.right(s.start("G", c), s.gram(s.start("F", r))), None)))(*script("supp_part")),
)

# --- convex ---------------------------------------------------------------------------------------------------------


def _convex(o, x, r, c):
    g, w = o.start("G", c), o.start("W", c)
    y = models.convex_basis(o, x, w)
    return g, w, y, models.convex_shared(o, x, y)


model_query("cvx_basis", "supp_part", lambda o, x, r, c: models.convex_basis(o, x, o.start("W", c)), None)
model_query("cvx_shared", "supp_part", lambda o, x, r, c: _convex(o, x, r, c)[3], None)
for _variant in ("paper", "small", "gram"):
    model_query(f"cvx_update_g_{_variant}", "supp_part", lambda o, x, r, c, v=_variant: models.convex_g(o, *_convex(o, x, r, c), v), 6)


def _convex_w(o, x, r, c):
    g, w, y, b = _convex(o, x, r, c)
    return models.convex_w(o, x, models.convex_g(o, g, w, y, b), w, b)


model_query("cvx_update_w", "supp_part", _convex_w, 6)
fit_query("cvx_fit_2", "supp_part", "convex", 2, "W")
fit_query("cvx_fit_k16", "nation_brand", "convex", 1, "W", 16)
add(
    "cvx_gram_first",
    lambda spark, d: baselines.convex_gram_first(t.nation_brand(spark, d), models.Frames(K).start("W", t.range_ids(spark, 25))),
    (lambda s, x, r, c: s.text(_factor(models.convex_shared(s, x, models.convex_basis(s, x, s.start("W", c))), None)))(*script("nation_brand")),
)

# --- three factors --------------------------------------------------------------------------------------------------


def _tri(o, r, c):
    return o.start("F", r), o.start("G", c), o.small("S", r)


model_query("tri_update_g", "supp_part", lambda o, x, r, c: models.tri_g(o, x, *_tri(o, r, c)), 6)
model_query("tri_update_f", "supp_part", lambda o, x, r, c: models.tri_f(o, x, *_tri(o, r, c))[0], 6)
model_query("tri_update_s_paper", "nation_brand", lambda o, x, r, c: models.tri_s(o, x, *_tri(o, r, c)), 6, small=True)
model_query("tri_update_s_reuse", "nation_brand", lambda o, x, r, c: models.tri_s(o, x, *_tri(o, r, c), o.merge(x, o.start("G", c), "j", "i", "XG")), 6, small=True)
fit_query("tri_fit_2", "nation_brand", "tri", 2, "F")
fit_query("tri_fit_2_core", "nation_brand", "tri", 2, "S")
fit_query("tri_fit_k16", "nation_brand", "tri", 1, "F", 16)
model_query("tri_fit_2_paper", "nation_brand", lambda o, x, r, c: cycles(o, "tri", o.keep(x), o.keep(r), o.keep(c), 2, variant="paper")["S"], 6, small=True, cut=True)

# --- a rule of one's own --------------------------------------------------------------------------------------------


def _orthogonal(s, x, r, c, n: int):
    """Two factors with G near orthogonal: its denominator is GG'X'F. Written out for the SQL; the engine has it as rules."""
    f, g = s.start("F", r), s.start("G", c)
    for _ in range(n):
        num = s.merge(x, f, "i", "j")
        g = s.update(g, num, s.cross(g, num), 0.5)
        f = s.update(f, s.merge(x, g, "j", "i"), s.gram(g))
    return g


add("rule_orthogonal", lambda spark, d: rounded(fitted("orthogonal", *load(spark, d, "supp_part"), 2).factors["G"]), (lambda s, x, r, c: s.text(_factor(_orthogonal(s, x, r, c, 2), 6)))(*script("supp_part")))

# --- measures -------------------------------------------------------------------------------------------------------


def _error(model: str, n: int, o, x, r, c):
    return models.ERRORS[model](o, x, cycles(o, model, x, r, c, n))


def history(spark: SparkSession, sf_dir: str, model: str = "two_factor", matrix: str = "supp_part", n: int = 3, k: int = K) -> DataFrame:
    """Relative squared error after each of n cycles of the engine."""
    found = fitted(model, *load(spark, sf_dir, matrix), n, k, errors=True).history
    return spark.createDataFrame([(h["iter"], h["rel"]) for h in found], "cycle bigint, rel double").withColumn("rel", F.round("rel", 6))


for _short, _model, _matrix in (("nmf", "two_factor", "supp_part"), ("cvx", "convex", "supp_part"), ("tri", "tri", "nation_brand")):
    _s, *_in = script(_matrix)
    add(f"obj_{_short}", lambda spark, d, m=_model, x=_matrix: history(spark, d, m, x, 1).select("rel"), _s.text(f"select round(rel, 6) rel from {_error(_model, 1, _s, *_in)}"))
_s, *_in = script("nation_brand", 16)
add("obj_nmf_k16", lambda spark, d: history(spark, d, "two_factor", "nation_brand", 1, 16).select("rel"), _s.text(f"select round(rel, 6) rel from {_error('two_factor', 1, _s, *_in)}"))
_s, _x, _r, _c = script("supp_part")
_state, _rows = models.start_state(_s, "two_factor", _r, _c), []
for _n in range(1, 4):
    _state = models.two_factor_cycle(_s, _x, _state)
    _rows.append(f"select cast({_n} as bigint) cycle, round(rel, 6) rel from {models.two_factor_error(_s, _x, _state)}")


def gains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The history with the change from cycle to cycle."""
    from pyspark.sql import Window as W

    return history(spark, sf_dir).withColumn("gain", F.round(F.lag("rel").over(W.orderBy("cycle")) - F.col("rel"), 6))


add("obj_history", gains, _s.text(f"select cycle, rel, round(lag(rel) over (order by cycle) - rel, 6) gain from ({' union all '.join(_rows)})"))


def divergence(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, r, c = load(spark, sf_dir, "supp_part")
    state = fitted("two_factor", x, r, c, 1).factors
    return analysis.i_divergence(x, state["F"], state["G"]).select(F.round("divergence", 6).alias("divergence"))


_s, _x, _r, _c = script("supp_part")
_state = cycles(_s, "two_factor", _x, _r, _c, 1)
add(
    "obj_idiv",
    divergence,
    _s.text(
        f"""select round((d + every) / total, 6) divergence from
(select sum(v * ln(v / (f.f0 * g.f0 + f.f1 * g.f1)) - v) d, sum(v) total from {_x} join {_state["F"]} f on i = f.id join {_state["G"]} g on j = g.id),
(select a0 * b0 + a1 * b1 every from (select sum(f0) a0, sum(f1) a1 from {_state["F"]}), (select sum(f0) b0, sum(f1) b1 from {_state["G"]}))"""
    ),
)


def _dense_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, r, c = load(spark, sf_dir, "nation_brand")
    state = cycles(models.Frames(K), "two_factor", x, r, c, 1)
    return baselines.squared_error_dense(x, state["F"], state["G"]).select(F.round("rel", 6).alias("rel"))


_s, *_in = script("nation_brand")
add("obj_dense", _dense_error, _s.text(f"select round(rel, 6) rel from {_error('two_factor', 1, _s, *_in)}"))

# --- reading factors ------------------------------------------------------------------------------------------------

_PICK = "case when round(f0, 6) >= round(f1, 6) then 0 else 1 end"
for _side in "FG":
    _s, _x, _r, _c = script("supp_part")
    add(f"assign_{'rows' if _side == 'F' else 'cols'}", lambda spark, d, s=_side: analysis.assign(fitted("two_factor", *load(spark, d, "supp_part"), 1).factors[s]), _s.text(f"select id, cast({_PICK} as bigint) cluster from {cycles(_s, 'two_factor', _x, _r, _c, 1)[_side]}"))


def _topics(x, rows, cols):
    return fitted("two_factor", x, rows, cols, 2).factors


def _text_input(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    words = checkpoint(text.doc_words(spark, sf_dir))  # counted once, for the vocabulary and for the cells
    vocab = checkpoint(text.vocabulary(words).select("word", "j"))
    x = words.join(F.broadcast(vocab), "word").select("i", "j", "v")
    return x, t.ids_of(spark, sf_dir, "documents", "doc_id"), vocab.select(F.col("j").alias("id")), vocab


def top_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, rows, cols, vocab = _text_input(spark, sf_dir)
    best = analysis.top_ids(_topics(x, rows, cols)["G"], 10)
    return best.join(vocab, best.id == vocab.j).select("component", "rank", "word")


def _text_script() -> tuple[Script, dict, str]:
    s = Script(K)
    vocab, x, rows = s.table(text.VOCAB_SQL, "vocab"), s.table(text.DOC_TERM_SQL, "x"), s.table("select distinct doc_id id from documents", "rows")
    return s, cycles(s, "two_factor", x, rows, s.table(f"select j id from {vocab}", "cols"), 2), vocab


_s, _state, _vocab = _text_script()
add(
    "top_words",
    top_words,
    _s.text(
        " union all ".join(
            f"(select cast({c} as bigint) component, row_number() over (order by round(f{c}, 6) desc, id) as rank, word from {_state['G']} join {_vocab} on id = j order by round(f{c}, 6) desc, id limit 10)" for c in range(K)
        )
    ),
)


def purity_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, rows, cols, _ = _text_input(spark, sf_dir)
    truth = t.read(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("quality").alias("label"))
    return analysis.purity(analysis.assign(_topics(x, rows, cols)["F"]), truth).select("n", F.round("purity", 6).alias("purity"))


_PURITY = "select cast(sum(n) as bigint) n, round(sum(most) / sum(n), 6) purity from (select sum(n) n, max(n) most from (select {pick} cluster, {label} as label, count(*) n from {f} join {truth} group by 1, 2) group by cluster)"
_s, _state, _ = _text_script()
add("purity_docs", purity_docs, _s.text(_PURITY.format(pick=_PICK, label="quality", f=_state["F"], truth="labels on id = doc_id")))
_s, *_in = script("vec_split")
add(
    "purity_vectors",
    lambda spark, d: analysis.purity(analysis.assign(fitted("two_factor", *load(spark, d, "vec_split"), 2).factors["F"]), t.read(spark, d, "embeddings").select(F.col("vec_id").alias("id"), "label")).select("n", F.round("purity", 6).alias("purity")),
    _s.text(_PURITY.format(pick=_PICK, label="label", f=cycles(_s, "two_factor", *_in, 2)["F"], truth="embeddings on id = vec_id")),
)

_NMI = """with c as (select {pick} cluster, {label} as label, count(*) n from {f} join {truth} group by 1, 2), t as (select cast(sum(n) as double) t from c),
hs as (select (select sum(-x / t * ln(x / t)) from (select sum(n) x from c group by cluster), t) hc, (select sum(-x / t * ln(x / t)) from (select sum(n) x from c group by label), t) hl, (select sum(-n / t * ln(n / t)) from c, t) hj)
select cast((select sum(n) from c) as bigint) n, round(case when hc + hl > 0 then (hc + hl - hj) / ((hc + hl) / 2) else 0 end, 6) nmi from hs"""
_s, *_in = script("vec_split")
add(
    "nmi_vectors",
    lambda spark, d: analysis.shared_information(analysis.assign(fitted("two_factor", *load(spark, d, "vec_split"), 2).factors["F"]), t.read(spark, d, "embeddings").select(F.col("vec_id").alias("id"), "label")).select("n", F.round("nmi", 6).alias("nmi")),
    _s.text("select * from (" + _NMI.format(pick=_PICK, label="label", f=cycles(_s, "two_factor", *_in, 2)["F"], truth="embeddings on id = vec_id") + ")"),
)
_s, _x, _r, _c = script("supp_part")
_one, _two_ = cycles(_s, "two_factor", _x, _r, _c, 1)["F"], cycles(_s, "two_factor", _x, _r, _c, 2)["F"]


def compare_cycles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How far each row factor moves from the first cycle to the second."""
    one, two = (fitted("two_factor", *load(spark, sf_dir, "supp_part"), n).factors["F"] for n in (1, 2))
    return rounded(analysis.compare(one, two))


add("compare_factors", compare_cycles, _s.text(f"select coalesce(a.id, b.id) id, round(greatest(abs(coalesce(a.f0, 0) - coalesce(b.f0, 0)), abs(coalesce(a.f1, 0) - coalesce(b.f1, 0))), 6) gap from {_one} a full join {_two_} b on a.id = b.id"))

# --- inputs of the experiments --------------------------------------------------------------------------------------


def _slices(x: DataFrame, settings: list[tuple[int, str]]) -> DataFrame:
    """nnz and sum of X under each setting's condition, in one pass."""
    each = x.select("v", F.explode(F.array_compact(F.array(*(F.when(F.expr(where), F.lit(n)) for n, where in settings)))).alias("setting"))
    return each.groupBy(F.col("setting").cast("bigint").alias("setting")).agg(F.count("*").alias("nnz"), F.sum("v").alias("v"))


def _slices_sql(sql: str, settings: list[tuple[int, str]]) -> str:
    return f"with x as ({sql}) " + " union all ".join(f"select * from (select cast({n} as bigint) setting, count(*) nnz, sum(v) v from x where {where}) where nnz > 0" for n, where in settings)


M_SLICES = [(2**p, f"i < {2**p}") for p in range(6, 18)]
DELTA_SLICES = [(n, f"(i * 31 + j * 17) % 32 < {n}") for n in (1, 2, 4, 8, 16, 32)]
BLOG_SLICES = [(20 * p, f"i % 5 < {p}") for p in range(1, 6)]
K_SETTINGS = (8, 16, 32, 64, 128)
add("wl_m_slice", lambda spark, d: _slices(t.order_part(spark, d), M_SLICES), _slices_sql(_OP, M_SLICES))
add("wl_delta_thin", lambda spark, d: _slices(t.supp_part(spark, d), DELTA_SLICES), _slices_sql(_SP, DELTA_SLICES))
add("wl_blog_fraction", lambda spark, d: _slices(text.doc_term(spark, d), BLOG_SLICES), _slices_sql(text.DOC_TERM_SQL, BLOG_SLICES))
add(
    "wl_k",
    lambda spark, d: t.cust_part(spark, d).agg(F.count("*").alias("nnz")).select("nnz", F.explode(F.array(*(F.lit(k).cast("bigint") for k in K_SETTINGS))).alias("k")).select("k", "nnz", (F.col("nnz") * F.col("k") * 2).alias("multiply_adds")),
    f"select k, nnz, nnz * k * 2 multiply_adds from (select count(*) nnz from ({_CP})), (select cast(unnest([{', '.join(map(str, K_SETTINGS))}]) as bigint) k)",
)


def _new_rows(o, x, r, c):
    return analysis.fold_in(o, x, r, o.start("G", c), 2)


def fold_in_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    x, rows, cols = load(spark, sf_dir, "cust_part")
    return rounded(_new_rows(models.Frames(K), x, rows, cols))


_s, _x, _r, _c = script("cust_part")
add("fold_in_rows", fold_in_rows, _s.text(_factor(_new_rows(_s, _x, _r, _c), 6)))

# --- plans, baselines, operators, streams ---------------------------------------------------------------------------



def executed_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Jobs and passes over X of one cycle of each model, counted from the products that the engine ran without sharing factors."""
    out = []
    for model in ("convex", "tri", "two_factor"):
        steps = engine.fit(*load(spark, sf_dir, "nation_brand"), engine.FitConfig(model=model, k=K, max_iter=1, check_every=0, share_limit=0)).steps
        out.append((model, sum(s.jobs for s in steps), sum(s.passes for s in steps)))
    return spark.createDataFrame(out, "model string, jobs bigint, passes bigint")


add("plan_jobs", executed_jobs, "select * from (values ('convex', 14::bigint, 4::bigint), ('tri', 21, 2), ('two_factor', 10, 2)) t(model, jobs, passes)")
add("plan_explain", chain.explain_examples, None)
model_query("base_all_outer_merge", "supp_part", lambda o, x, r, c: baselines.all_outer_merge_g(o, x, *_two(o, r, c)), 6)
add("base_all_share", partial(baselines.all_share_g, k=K), ORACLE_SQL["nmf_update_g"])
add("base_direct_rule", partial(baselines.direct_rule_g, k=K), ORACLE_SQL["nmf_update_g"])
add("base_relayout_each_cycle", partial(baselines.relayout_each_cycle, k=K, n=2), (lambda s, x, r, c: s.text(_factor(cycles(s, "two_factor", x, r, c, 2)["G"], 6)))(*script("supp_part")))
model_query("base_no_sharing", "supp_part", lambda o, x, r, c: baselines.convex_without_sharing(o, x, r, c), 6)
add("base_builtin_gram", baselines.builtin_gram, None)
add("base_builtin_als", baselines.builtin_als, None)
add("base_builtin_kmeans", baselines.builtin_kmeans, None)
for _name, (_query, _sql) in relational.QUERIES.items():
    add(_name, _query, _sql)
for _name, _query in (("st_tumbling", windows.tumbling), ("st_sliding", windows.sliding), ("st_session", windows.sessions), ("st_watermark", windows.watermarked), ("st_dedup", windows.deduplicated)):
    add(_name, _query, windows.SQL[_name])
