"""Registered queries over the given tables, each with the SQL that a second engine checks it with."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from dyadfactor import experiments as ex
from dyadfactor.functions import vectors as vc
from dyadfactor.operators import factor as fc
from dyadfactor.operators import fit as ft
from dyadfactor.operators import metrics as mt
from dyadfactor.operators import recommend as rc
from dyadfactor.plans import layout
from dyadfactor.plans import packed as pk
from dyadfactor.sources import dyads as dy
from dyadfactor.streaming import growing as gr

K = 4
QUERIES, ORACLE = {}, {}


def table(spark, sf_dir, name):
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def query(name, sql=None):
    def put(f):
        QUERIES[name] = f
        if sql:
            ORACLE[name] = sql
        return f

    return put


# ---------------------------------------------------------------- fixtures


def raw_purchases(spark, d):
    return dy.purchases(table(spark, d, "orders"), table(spark, d, "lineitem"))


_BUILT = {}


def built(spark, d, name, make):
    """An indexed matrix of the read-only tables in ``d``, written once in a session and read by every query after that."""
    at = (spark.sparkContext.applicationId, d, name)
    if at not in _BUILT:
        _BUILT[at] = make()
    return _BUILT[at]


def purchases(spark, d):
    return built(spark, d, "buy", lambda: dy.index_dyads(raw_purchases(spark, d), "o_custkey", "l_partkey")[0])


def lifetimes(spark, d):
    return built(spark, d, "life", lambda: layout.written(dy.lifetimes(table(spark, d, "events"))))


def raw_terms(spark, d):
    return dy.doc_terms(table(spark, d, "documents"))


def indexed_terms(spark, d):
    """(A, rows(doc_id, i), columns(term, j))."""
    return built(spark, d, "term", lambda: dy.index_dyads(raw_terms(spark, d), "doc_id", "term"))


def terms(spark, d):
    return indexed_terms(spark, d)[0]


#: The highest rank that queries ask packed terms for.
MOST = 10


def packed_terms(spark, d):
    """The documents by terms in blocks; None if factors are too large for them."""
    return built(spark, d, "packed terms", lambda: pk.Packed.of_documents(table(spark, d, "documents"), k=MOST))


def quantities(spark, d):
    return table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.sum("l_quantity").alias("a"))


def raw_suppliers(spark, d):
    both = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return dy.count_dyads(both, "o_custkey", "l_suppkey")


def suppliers(spark, d):
    return built(spark, d, "supp", lambda: layout.written(raw_suppliers(spark, d).select(F.col("o_custkey").alias("i"), F.col("l_suppkey").alias("j"), "a")))


def signed(spark, d):
    return built(spark, d, "signed", lambda: layout.written(dy.signed_parts(table(spark, d, "embeddings"))))


def prepare(spark, d):
    """Build every fixture; benchmarks do so before their clock starts."""
    for make, _ in FIX.values():
        make(spark, d).count()


def unit_sql(a, b, seed):
    x = f"((({a}) % {vc.P}) * {vc.MUL_A} + (({b}) % {vc.P}) * {vc.MUL_B} + {seed * vc.MUL_SEED + vc.ADD_0}) % {vc.P}"
    x = f"(({x}) * ({x}) + {vc.ADD_1}) % {vc.P}"
    return f"(cast((({x}) * ({x}) + {vc.ADD_2}) % {vc.P} as double) / {vc.P})"


RAW_BUY = "buy as (select o_custkey, l_partkey, cast(count(*) as double) a from orders join lineitem on o_orderkey = l_orderkey group by all)"
BUY = f"{RAW_BUY}, a as (select dense_rank() over (order by o_custkey) - 1 i, dense_rank() over (order by l_partkey) - 1 j, a from buy)"
ITEM = "cast(json_extract_string(props, '$.k') as bigint)"
LIFE = f"a as (select user_id i, {ITEM} j, avg(value) a from events where value > 0 group by all)"
RAW_TERM = """tok as (select doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) term from documents),
cnt as (select doc_id, term, cast(count(*) as double) a from tok group by all),
often as (select term from cnt group by term having count(*) >= 5),
term as (select doc_id, term, a from cnt semi join often using (term))"""
TERM = f"{RAW_TERM}, a as (select dense_rank() over (order by doc_id) - 1 i, dense_rank() over (order by term) - 1 j, a from term)"
QUANTITY = "a as (select l_suppkey i, l_partkey j, sum(l_quantity) a from lineitem group by all)"
SUPPLIER = "a as (select o_custkey i, l_suppkey j, cast(count(*) as double) a from orders join lineitem on o_orderkey = l_orderkey group by all)"
SIGNED = "e as (select vec_id i, unnest(embedding)::double x, generate_subscripts(embedding, 1) - 1 p, len(embedding) d from embeddings), a as (select i, cast(case when x > 0 then p else p + d end as bigint) j, abs(x) a from e where x <> 0)"
FIX = {"buy": (purchases, BUY), "life": (lifetimes, LIFE), "term": (terms, TERM), "quantity": (quantities, QUANTITY), "supp": (suppliers, SUPPLIER), "signed": (signed, SIGNED)}


def walk_sql(key, seed, columns):
    steps = ", ".join(map(str, dy.STEPS))
    return f"cast(floor({unit_sql(key, '0', seed)} * {columns}) as bigint)", f"([{steps}])[cast(floor({unit_sql(key, '1', seed)} * {len(dy.STEPS)}) as integer) + 1]"


def start_sql(k=K):
    f = f"(select cast(range as integer) f from range({k}))"
    return (
        f"w0 as materialized (select i, f, 0.1 + {unit_sql('i', 'f', 1)} v from (select distinct cast(i as bigint) i from a), {f}),\n"
        f"h0 as materialized (select j, f, 0.1 + {unit_sql('j', 'f', 2)} v from (select distinct cast(j as bigint) j from a), {f})"
    )


def sides_sql(side, w, h):
    return ("j", "i", h, w) if side == "H" else ("i", "j", w, h)


def cells_sql(out, w, h):
    return f"{out} as (select a.i, a.j, a.a, greatest(sum({w}.v * {h}.v), 1e-12) r from a join {w} on a.i = {w}.i join {h} on a.j = {h}.j and {w}.f = {h}.f group by a.i, a.j, a.a)"


def parts_sql(model, side, w, h, tag, extra=None):
    """CTEs whose last, n<tag>, is (key, f, x, y) of one half-update."""
    own, other, factor, opp = sides_sql(side, w, h)
    if model == "gaussian":
        l1, mu = (extra or {}).get("l1", 0), (extra or {}).get("mu", 0)
        y = f"g{tag} as materialized (select p.f p, q.f q, sum(p.v * q.v) c from {opp} p join {opp} q using ({other}) group by all)"
        x = f"x{tag} as materialized (select a.{own}, t.f, sum(a.a * t.v) x from a join {opp} t on a.{other} = t.{other} group by all)"
        yy = f"y{tag} as materialized (select t.{own}, g.p f, sum(g.c * t.v) y from {factor} t join g{tag} g on g.q = t.f group by all)"
        if not mu:
            return f"{y},\n{x},\n{yy},\nn{tag} as (select y.{own}, y.f, coalesce(x, 0) x, y + {l1} y from y{tag} y left join x{tag} x on x.{own} = y.{own} and x.f = y.f)"
        z = f"s{tag} as materialized (select p.f p, q.f q, sum(p.v * q.v) c from {factor} p join {factor} q using ({own}) group by all),\nz{tag} as materialized (select t.{own}, s.p f, sum(s.c * t.v) z from {factor} t join s{tag} s on s.q = t.f group by all)"
        return f"{y},\n{x},\n{yy},\n{z},\nn{tag} as (select y.{own}, y.f, coalesce(x, 0) + {mu} * t.v x, y + {mu} * z y from y{tag} y join z{tag} z on z.{own} = y.{own} and z.f = y.f join {factor} t on t.{own} = y.{own} and t.f = y.f left join x{tag} x on x.{own} = y.{own} and x.f = y.f)"
    cells = cells_sql(f"r{tag}", w, h)
    q = "c.a / c.r" if model == "poisson" else "c.a / (c.r * c.r)"
    x = f"x{tag} as (select c.{own}, t.f, sum({q} * t.v) x, sum(t.v / c.r) d from r{tag} c join {opp} t on c.{other} = t.{other} group by all)"
    if model == "poisson":
        return f"{cells},\n{x},\ny{tag} as (select f, sum(v) y from {opp} group by f),\nn{tag} as (select t.{own}, t.f, coalesce(x, 0) x, y from {factor} t join y{tag} y on y.f = t.f left join x{tag} x on x.{own} = t.{own} and x.f = t.f)"
    return f"{cells},\n{x},\nn{tag} as (select {own}, f, x, d y from x{tag})"


def update_sql(model, side, w, h, tag, out, extra=None):
    own, _, factor, _ = sides_sql(side, w, h)
    power = (extra or {}).get("damping", 1)
    ratio = f"n.x / greatest(n.y, 1e-12)" if power == 1 else f"pow(n.x / greatest(n.y, 1e-12), {power})"
    return f"{parts_sql(model, side, w, h, tag, extra)},\n{out} as materialized (select t.{own}, t.f, t.v * {ratio} v from {factor} t join n{tag} n on n.{own} = t.{own} and n.f = t.f)"


def long(frame, key, name, digits=9):
    x = frame.select(F.col(key).cast("long").alias(key), F.posexplode(name).alias("f", "v"))
    return x.select(key, F.col("f").cast("int").alias("f"), F.round("v", digits).alias("v"))


def long_sql(fix, ctes, name, key, digits=9, value="v", k=K):
    return f"with {fix},\n{start_sql(k)},\n{ctes}\nselect cast({key} as bigint) {key}, cast(f as integer) f, round({value}, {digits}) v from {name}"


def begin(fixture, spark, d, k=K):
    a = FIX[fixture][0](spark, d)
    return (a, *fc.start(a, k))


HOME = {"gaussian": "buy", "poisson": "buy", "exponential": "life"}

# ---------------------------------------------------------------- dyads

query("count_purchases", f"with {RAW_BUY} select * from buy")(raw_purchases)
query("count_doc_terms", f"with {RAW_TERM} select * from term")(raw_terms)


@query(
    "count_user_sites",
    f"""with n as (select count(*) n from pages), l as (select user_id, regexp_replace(lower(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)), '^www\\.', '') host
from events, n join pages on page_id = {ITEM} % n.n) select user_id, host, cast(count(*) as double) a from l group by all""",
)
def count_user_sites(spark, d):
    return dy.count_dyads(dy.browse_log(table(spark, d, "events"), table(spark, d, "pages")), "user_id", "host")


HOST_SQL = "regexp_replace(lower(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)), '^www\\.', '')"


@query("site_host", f"select page_id, {HOST_SQL} site from pages")
def site_host(spark, d):
    return table(spark, d, "pages").select("page_id", dy.site_of("url").alias("site"))


@query("site_domain", f"select page_id, array_to_string(list_slice(string_split({HOST_SQL}, '.'), -2, -1), '.') site from pages")
def site_domain(spark, d):
    return table(spark, d, "pages").select("page_id", dy.site_of("url", "domain").alias("site"))


@query("index_rows", "select o_custkey, cast(row_number() over (order by o_custkey) - 1 as bigint) i from (select distinct o_custkey from orders join lineitem on o_orderkey = l_orderkey)")
def index_rows(spark, d):
    return dy.dense_ids(raw_purchases(spark, d), "o_custkey", "i")


@query("index_cols", "select l_partkey, cast(row_number() over (order by l_partkey) - 1 as bigint) j from (select distinct l_partkey from orders join lineitem on o_orderkey = l_orderkey)")
def index_cols(spark, d):
    return dy.dense_ids(raw_purchases(spark, d), "l_partkey", "j")


query("transpose_dyads", f"with {BUY} select cast(j as bigint) i, cast(i as bigint) j, a from a")(lambda s, d: dy.transpose(purchases(s, d)))
query("row_sums", f"with {BUY} select cast(i as bigint) i, sum(a) total from a group by 1")(lambda s, d: dy.row_sums(purchases(s, d)))
query("col_sums", f"with {BUY} select cast(j as bigint) j, sum(a) total from a group by 1")(lambda s, d: dy.col_sums(purchases(s, d)))
query("density", f"with {BUY} select cast(max(i) + 1 as bigint) m, cast(max(j) + 1 as bigint) n, count(*) nonzeros, count(*)::double / ((max(i) + 1) * (max(j) + 1)) density from a")(lambda s, d: dy.density(purchases(s, d)))

IDF = "df as (select j, count(*) df from a group by j), m as (select count(distinct i) m from a)"
for _name, _tf, _idf, _args in (
    ("tfidf_raw", "a", "ln(m::double / df)", {}),
    ("tfidf_log", "(1 + ln(a))", "ln(m::double / df)", {"tf": "log"}),
    ("tfidf_smooth", "a", "(ln((1.0::double + m) / (1.0::double + df)) + 1)", {"smooth": True}),
):

    def _tfidf(s, d, args=_args):
        return dy.tfidf(terms(s, d), **args).select("i", "j", F.round("a", 9).alias("a"))

    query(_name, f"with {TERM}, {IDF} select cast(i as bigint) i, cast(j as bigint) j, round({_tf} * {_idf}, 9) a from a join df using (j), m where {_tf} * {_idf} > 0")(_tfidf)


@query("tfidf_l2", f"with {TERM}, {IDF}, t as (select i, j, a * ln(m::double / df) a from a join df using (j), m), s as (select i, sqrt(sum(a * a)) s from t group by i) select cast(i as bigint) i, cast(j as bigint) j, round(a / s, 9) a from t join s using (i) where a / s > 0")
def tfidf_l2(s, d):
    return dy.tfidf(terms(s, d), norm="l2").select("i", "j", F.round("a", 9).alias("a"))


@query("dwell_gaps", f"with g as (select user_id, {ITEM} item, event_id, (epoch_us(lead(ts) over (partition by user_id order by ts, event_id)) - epoch_us(ts)) / 1e6 as seconds from events) select user_id, item, event_id, round(seconds, 6) as seconds from g where seconds is not null")
def dwell_gaps(s, d):
    return dy.dwell(table(s, d, "events")).withColumn("seconds", F.round("seconds", 6))


@query("lifetime_mean", f"with {LIFE} select i, j, round(a, 9) a from a")
def lifetime_mean(s, d):
    return lifetimes(s, d).select("i", "j", F.round("a", 9).alias("a"))


@query("ctr", f"select user_id i, {ITEM} j, count(*) filter (event_type = 'view') impressions, count(*) filter (event_type = 'click') clicks, case when count(*) filter (event_type = 'view') > 0 then (count(*) filter (event_type = 'click'))::double / count(*) filter (event_type = 'view') end ctr from events where event_type in ('view', 'click') group by 1, 2")
def ctr(s, d):
    return dy.click_rates(table(s, d, "events"))


@query("sum_quantity_dyads", "select l_suppkey i, l_partkey j, sum(l_quantity) a from lineitem group by 1, 2")
def sum_quantity(s, d):
    return table(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("i"), F.col("l_partkey").alias("j")).agg(F.sum("l_quantity").alias("a"))


@query("embedding_split", "with e as (select vec_id i, unnest(embedding)::double x, generate_subscripts(embedding, 1) - 1 p, len(embedding) d from embeddings) select i, cast(case when x > 0 then p else p + d end as bigint) j, abs(x) a from e where x <> 0")
def embedding_split(s, d):
    return dy.signed_parts(table(s, d, "embeddings"))


def _cells_random(value, m=64, n=48, density=0.1):
    each = n * density
    first, step = walk_sql("i", 7, n)
    size = f"{int(each)} + cast({unit_sql('i', '2', 7)} < {each - int(each)!r} as integer)"
    cells = f"select i, (s + d * t) % {n} j from (select i, {first} s, {step} t, unnest(range({size})) d from (select range i from range({m})))"
    return f"select cast(i as bigint) i, cast(j as bigint) j, cast({value} as double) a from ({cells})"


_U8 = unit_sql("i", "j", 8)
for _kind, _value in {
    "uniform": f"0.1 + {_U8}",
    "poisson": f"1 + floor({_U8} * 5)",
    "exponential": f"round(-ln(1 - {_U8}) + 1e-6, 9)",
    "planted": "round(" + " + ".join(f"(0.1 + {unit_sql('i', f, 9)}) * (0.1 + {unit_sql('j', f, 10)})" for f in range(3)) + ", 9)",
}.items():

    def _random(s, d, kind=_kind):
        x = dy.random_dyads(s, 64, 48, 0.1, values=kind)
        return x.withColumn("a", F.round("a", 9)) if kind in ("exponential", "planted") else x

    query(f"random_dyads_{_kind}", _cells_random(_value))(_random)

# ---------------------------------------------------------------- factors

query("init_w", long_sql(BUY, "o as (select 1)", "w0", "i"))(lambda s, d: long(begin("buy", s, d)[1], "i", "w"))
query("init_h", long_sql(BUY, "o as (select 1)", "h0", "j"))(lambda s, d: long(begin("buy", s, d)[2], "j", "h"))

for _model, _fx in HOME.items():
    for _side, _own, _vec in (("H", "j", "h"), ("W", "i", "w")):

        def _num(s, d, model=_model, fx=_fx, side=_side, own=_own):
            a, w, h = begin(fx, s, d)
            return long(fc.numerator(a, w, h, side, fc.MODELS[model], K), own, "x", 6)

        def _upd(s, d, model=_model, fx=_fx, side=_side, own=_own, vec=_vec):
            a, w, h = begin(fx, s, d)
            return long(fc.update(a, w, h, side, fc.MODELS[model], K), own, vec)

        def _upd32(s, d, model=_model, fx=_fx, side=_side, own=_own, vec=_vec):
            return long(fc.update(*begin(fx, s, d, 32), side, fc.MODELS[model], 32), own, vec, 7)

        query(f"update_{_model}_{_side.lower()}_rank32", long_sql(FIX[_fx][1], update_sql(_model, _side, "w0", "h0", "1", "o"), "o", _own, 7, k=32))(_upd32)
        query(f"numerator_{_model}_{_side.lower()}", long_sql(FIX[_fx][1], parts_sql(_model, _side, "w0", "h0", "1"), "x1", _own, 6, "x"))(_num)
        query(f"update_{_model}_{_side.lower()}", long_sql(FIX[_fx][1], update_sql(_model, _side, "w0", "h0", "1", "o"), "o", _own))(_upd)

    def _iter(s, d, model=_model, fx=_fx):
        a = FIX[fx][0](s, d)
        return long(ft.iterate(a, K, fc.MODELS[model], 2)[0], "i", "w", 8)

    _steps = ",\n".join([update_sql(_model, "H", "w0", "h0", "1", "h1"), update_sql(_model, "W", "w0", "h1", "2", "w1"), update_sql(_model, "H", "w1", "h1", "3", "h2"), update_sql(_model, "W", "w1", "h2", "4", "w2")])
    query(f"iterate2_{_model}", long_sql(FIX[_fx][1], _steps, "w2", "i", 8))(_iter)

    _losses = {
        "gaussian": "select round((select sum(a * a - 2 * a * r) from r9) + (select sum(p.c * q.c) from gw p join gh q using (p, q)), 3) loss",
        "poisson": "select round((select sum(s.v * t.v) from (select f, sum(v) v from w0 group by f) s join (select f, sum(v) v from h0 group by f) t using (f)) - (select sum(a * ln(r)) from r9), 3) loss",
        "exponential": "select round((select sum(ln(r) + a / r) from r9), 3) loss",
    }
    _grams = "gw as (select p.f p, q.f q, sum(p.v * q.v) c from w0 p join w0 q using (i) group by all), gh as (select p.f p, q.f q, sum(p.v * q.v) c from h0 p join h0 q using (j) group by all)"

    def _loss(s, d, model=_model, fx=_fx):
        a, w, h = begin(fx, s, d)
        return fc.loss(a, w, h, fc.MODELS[model], K).select(F.round("loss", 3).alias("loss"))

    query(f"loss_{_model}", f"with {FIX[_fx][1]},\n{start_sql()},\n{cells_sql('r9', 'w0', 'h0')},\n{_grams}\n{_losses[_model]}")(_loss)

    _like = {
        "gaussian": "-0.5 * ln(2 * pi()) - (a - r) * (a - r) / 2",
        "poisson": "a * ln(r) - r - lgamma(a + 1)",
        "exponential": "-ln(r) - a / r",
    }[_model]

    def _ll(s, d, model=_model, fx=_fx):
        a, w, h = begin(fx, s, d)
        return fc.log_likelihood(a, w, h, fc.MODELS[model]).select(F.round("log_likelihood", 3).alias("log_likelihood"))

    query(f"log_likelihood_{_model}", f"with {FIX[_fx][1]},\n{start_sql()},\n{cells_sql('r9', 'w0', 'h0')}\nselect round(sum({_like}), 3) log_likelihood from r9")(_ll)

    def _history(s, d, model=_model, fx=_fx):
        losses = ft.fit(FIX[fx][0](s, d), K, fc.MODELS[model], 2, history=True)[2]
        x = mt.loss_change(s.createDataFrame([(int(t), float(v)) for t, v in losses], "iteration int, loss double"))
        return x.select("iteration", *[F.round(c, 3).alias(c) for c in ("loss", "change", "smooth")])

    def _loss_at(w, h, t, model=_model):
        r = f"r{t}9"
        grams = f"gw{t} as (select p.f p, q.f q, sum(p.v * q.v) c from {w} p join {w} q using (i) group by all), gh{t} as (select p.f p, q.f q, sum(p.v * q.v) c from {h} p join {h} q using (j) group by all)"
        body = {
            "gaussian": f"select (select sum(a * a - 2 * a * r) from {r}) + (select sum(p.c * q.c) from gw{t} p join gh{t} q using (p, q))",
            "poisson": f"select (select sum(s.v * t.v) from (select f, sum(v) v from {w} group by f) s join (select f, sum(v) v from {h} group by f) t using (f)) - (select sum(a * ln(r)) from {r})",
            "exponential": f"select (select sum(ln(r) + a / r) from {r})",
        }[model]
        return f"{cells_sql(r, w, h)}, {grams}, l{t} as ({body} loss)"

    _change = "select iteration, round(loss, 3) loss, round(loss - lag(loss) over (order by iteration), 3) \"change\", round(avg(loss) over (order by iteration rows 2 preceding), 3) smooth from hist"
    _hist_sql = f"with {FIX[_fx][1]},\n{start_sql()},\n{_steps},\n{_loss_at('w1', 'h1', 1)},\n{_loss_at('w2', 'h2', 2)},\nhist as (select 1 iteration, loss from l1 union all select 2, loss from l2) {_change}"
    query(f"loss_history_{_model}", _hist_sql)(_history)

    def _fit(s, d, model=_model, fx=_fx):
        return long(ft.fit(FIX[fx][0](s, d), K, fc.MODELS[model], 2)[1], "j", "h", 8)

    query(f"fit_{_model}", long_sql(FIX[_fx][1], _steps, "h2", "j", 8))(_fit)

query("fit_restarting", ORACLE["fit_gaussian"])(lambda s, d: long(ft.fit_restarting(purchases(s, d), K, fc.Gaussian(), 2)[1], "j", "h", 8))
_WH = f"{update_sql('gaussian', 'W', 'w0', 'h0', '1', 'w1')},\n{update_sql('gaussian', 'H', 'w1', 'h0', '2', 'h1')}"
query("fit_order_wh", long_sql(BUY, _WH, "h1", "j", 8))(lambda s, d: long(ft.fit(purchases(s, d), K, fc.Gaussian(), 1, order="WH")[1], "j", "h", 8))


@query("fit_stop_rule", long_sql(BUY, f"{update_sql('gaussian', 'H', 'w0', 'h0', '1', 'h1')},\n{update_sql('gaussian', 'W', 'w0', 'h1', '2', 'w1')},\n{update_sql('gaussian', 'H', 'w1', 'h1', '3', 'h2')}", "h2", "j", 8))
def fit_stop_rule(s, d):
    """A tolerance that any change is within stops a fit after its second iteration."""
    return long(ft.fit(purchases(s, d), K, fc.Gaussian(), 9, tol=1e9)[1], "j", "h", 8)


for _norm, _scale in (("l1", "sum(v)"), ("l2", "sqrt(sum(v * v))")):

    def _normal(s, d, norm=_norm, pos=0):
        a, w, h = begin("buy", s, d)
        return long(fc.normalize_factors(w, h, K, norm)[pos], "ij"[pos], "wh"[pos], 6)

    _scaled = f"sc as (select f, greatest({_scale}, 1e-12) s from w0 group by f)"
    query(f"normalize_{_norm}_w", long_sql(BUY, f"{_scaled}, o as (select i, f, v / s v from w0 join sc using (f))", "o", "i", 6))(_normal)
    query(f"normalize_{_norm}_h", long_sql(BUY, f"{_scaled}, o as (select j, f, v * s v from h0 join sc using (f))", "o", "j", 6))(lambda s, d, norm=_norm, f=_normal: f(s, d, norm, 1))

for _name, _fx, _model in (("quantity", "quantity", "gaussian"), ("embeddings", "signed", "gaussian"), ("customer_supplier", "supp", "poisson")):

    def _real(s, d, fx=_fx, model=_model):
        return long(fc.update(*begin(fx, s, d), "H", fc.MODELS[model], K), "j", "h", 7)

    query(f"update_{_name}_h", long_sql(FIX[_fx][1], update_sql(_model, "H", "w0", "h0", "1", "o"), "o", "j", 7))(_real)


@query("init_xxhash")
def init_xxhash(s, d):
    return long(fc.init_factor(purchases(s, d), "j", K, 2, "h", "xxhash"), "j", "h")



def _gram_query(name, pos, key, vec):
    def run(s, d):
        c = fc.gram(begin("buy", s, d)[pos], vec, K)
        x = c.select(F.posexplode("c").alias("n", "v"))
        return x.select(F.floor(F.col("n") / K).cast("int").alias("p"), (F.col("n") % K).cast("int").alias("q"), F.round("v", 6).alias("v"))

    query(name, f"with {BUY},\n{start_sql()} select p.f p, q.f q, round(sum(p.v * q.v), 6) v from {vec}0 p join {vec}0 q using ({key}) group by 1, 2")(run)


_gram_query("gram_w", 1, "i", "w")
_gram_query("gram_h", 2, "j", "h")


def _apply(side):
    def run(s, d):
        _, w, h = begin("buy", s, d)
        c, f, key, vec = (fc.gram(w, "w", K), h, "j", "h") if side == "H" else (fc.gram(h, "h", K), w, "i", "w")
        return long(fc.apply_small(c, f, vec, K), key, "y", 6)

    return run


query("apply_gram_h", long_sql(BUY, parts_sql("gaussian", "H", "w0", "h0", "1"), "y1", "j", 6, "y"))(_apply("H"))
query("apply_gram_w", long_sql(BUY, parts_sql("gaussian", "W", "w0", "h0", "1"), "y1", "i", 6, "y"))(_apply("W"))


def _sum_query(name, pos, vec):
    def run(s, d):
        x = fc.column_sum(begin("buy", s, d)[pos], vec, K).select(F.posexplode("s").alias("f", "v"))
        return x.select(F.col("f").cast("int").alias("f"), F.round("v", 6).alias("v"))

    query(name, f"with {BUY},\n{start_sql()} select f, round(sum(v), 6) v from {vec}0 group by f")(run)


_sum_query("colsum_w", 1, "w")
_sum_query("rowsum_h", 2, "h")


@query("denominator_exponential_observed", long_sql(LIFE, parts_sql("exponential", "H", "w0", "h0", "1"), "n1", "j", 6, "y"))
def denominator_observed(s, d):
    return long(fc.exponential_parts(*begin("life", s, d), "H", K), "j", "y", 6)


@query("denominator_exponential_all", long_sql(LIFE, "r1 as (select w0.i, h0.j, greatest(sum(w0.v * h0.v), 1e-12) r from w0 join h0 using (f) group by all), y1 as (select r1.j, w0.f, sum(w0.v / r) y from r1 join w0 using (i) group by all)", "y1", "j", 6, "y"))
def denominator_all(s, d):
    _, w, h = begin("life", s, d)
    return long(fc.dense_denominator(w, h, "H", K), "j", "y", 6)


@query("y_via_reconstruction", long_sql(LIFE, parts_sql("gaussian", "H", "w0", "h0", "1"), "y1", "j", 6, "y"))
def y_dense(s, d):
    _, w, h = begin("life", s, d)
    return long(fc.y_via_reconstruction(w, h, "H", K), "j", "y", 6)


@query("gradient_exponential", long_sql(LIFE, parts_sql("exponential", "H", "w0", "h0", "1"), "n1", "j", 5, "y - x"))
def gradient(s, d):
    return long(fc.gradient(*begin("life", s, d), "H", K), "j", "g", 5)


@query("additive_step_exponential", long_sql(LIFE, f"{parts_sql('exponential', 'H', 'w0', 'h0', '1')}, o as (select t.j, t.f, greatest(t.v + 0.000001 * (n.x - n.y), 1e-12) v from h0 t join n1 n on n.j = t.j and n.f = t.f)", "o", "j", 8))
def additive(s, d):
    return long(fc.additive_step(*begin("life", s, d), "H", K, 0.000001), "j", "h", 8)


for _name, _fx, _obj, _extra in (
    ("damped_exponential", "life", fc.Exponential(damping=0.5), {"damping": 0.5}),
    ("l1_gaussian", "buy", fc.Gaussian(l1=0.5), {"l1": 0.5}),
    ("orthogonal_gaussian", "buy", fc.Gaussian(orthogonal=0.1), {"mu": 0.1}),
):

    def _variant(s, d, obj=_obj, fx=_fx):
        return long(fc.update(*begin(fx, s, d), "H", obj, K), "j", "h")

    query(_name, long_sql(FIX[_fx][1], update_sql(_obj.name, "H", "w0", "h0", "1", "o", _extra), "o", "j"))(_variant)

for _plan in layout.PLANS:

    def _by_plan(s, d, plan=_plan):
        a, w, h = begin("buy", s, d)
        if plan == "colocated":
            placed = layout.Placed(a, 8)
            a, w = placed.by["i"], placed.factor(w, "i")
        return long(fc.numerator(a, w, h, "H", fc.Gaussian(), K, plan), "j", "x", 6)

    query(f"plan_{_plan}_gaussian_h", ORACLE["numerator_gaussian_h"])(_by_plan)

    for _model in ("poisson", "exponential"):

        def _other_plan(s, d, plan=_plan, model=_model):
            a, w, h = begin(HOME[model], s, d)
            if plan == "colocated":
                placed = layout.Placed(a, 8)
                a, w = placed.by["i"], placed.factor(w, "i")
            return long(fc.update(a, w, h, "H", fc.MODELS[model], K, plan), "j", "h", 8)

        query(f"plan_{_plan}_{_model}_h", long_sql(FIX[HOME[_model]][1], update_sql(_model, "H", "w0", "h0", "1", "o"), "o", "j", 8))(_other_plan)

for _model, _fx in (("poisson", "buy"), ("exponential", "life")):

    def _unfused(s, d, model=_model, fx=_fx):
        return long(fc.numerator(*begin(fx, s, d), "H", fc.MODELS[model], K, fuse=False), "j", "x", 6)

    query(f"unfused_{_model}_h", ORACLE[f"numerator_{_model}_h"])(_unfused)


@query("weibull_pdf", "select event_id, round(2.0 / 50 * pow(value, 1.0) * exp(-pow(value, 2.0) / 50), 12) p from events where value > 0")
def weibull_pdf(s, d):
    return table(s, d, "events").where("value > 0").select("event_id", F.round(vc.weibull_pdf("value", 2.0, 50.0), 12).alias("p"))


@query("exponential_pdf", "select event_id, round(exp(-value / 50) / 50, 12) p from events where value > 0")
def exponential_pdf(s, d):
    return table(s, d, "events").where("value > 0").select("event_id", F.round(vc.exponential_pdf("value", 50.0), 12).alias("p"))


@query("weibull_mean", "select range g, round(pow(50.0, 1.0 / range) * gamma(1 + 1.0 / range), 8) mean from range(1, 9)")
def weibull_mean(s, d):
    x = s.range(1, 9).withColumnRenamed("id", "g")
    return x.select("g", F.round(vc.weibull_mean(F.col("g").cast("double"), F.lit(50.0)), 8).alias("mean"))


# ---------------------------------------------------------------- evaluation

#: Users and unvisited columns of the published protocol.
USERS, NEG = 1000, 99


def eval_sql(a="a"):
    """CTEs of the hold-out protocol over the matrix table ``a``."""
    first, step = walk_sql("i", 13, f"(select max(j) + 1 from {a})")
    return f"""n as (select i, count(*) n from {a} group by i), u as materialized (select i, n from n order by n desc, i limit {USERS}),
held as materialized (select i, arg_min(j, (x, j)) j from (select i, j, {unit_sql('i', 'j', 3)} x from {a} semi join u using (i)) group by i),
train as materialized (select m.* from {a} m anti join held on m.i = held.i and m.j = held.j),
dr as (select i, d, (s + d * t) % (select max(j) + 1 from {a}) j from (select i, {first} s, {step} t, unnest(range(least((select max(j) + 1 from {a}), n + {NEG}))) d from u)),
fr as (select dr.* from dr anti join {a} m on m.i = dr.i and m.j = dr.j),
neg as materialized (select i, j from (select i, j, row_number() over (partition by i order by d) r from fr) where r <= {NEG}),
cases as materialized (select i, j, true is_holdout from held union all select i, j, false from neg semi join held using (i))"""


EVAL_SQL = eval_sql()


def evaluation(s, d, fixture="term"):
    def make():
        a = FIX[fixture][0](s, d)
        users = layout.written(rc.top_rows(a, USERS))
        held = layout.written(rc.holdout(a, users))
        n = a.agg(F.max("j") + 1).first()[0]
        negative = layout.written(rc.negatives(a, users, n, NEG))
        return a, users, held, negative, layout.written(rc.cases(held, negative))

    return built(s, d, f"cases of {fixture}", make)


def _eval(name, pick, select):
    query(name, f"with {TERM}, {EVAL_SQL} {select}")(lambda s, d: pick(*evaluation(s, d)))


_eval("top_users", lambda a, u, h, n, c: u, "select cast(i as bigint) i, n from u")
_eval("holdout", lambda a, u, h, n, c: h, "select cast(i as bigint) i, cast(j as bigint) j from held")
_eval("train_without_holdout", lambda a, u, h, n, c: rc.train_without(a, h), "select cast(i as bigint) i, cast(j as bigint) j, a from train")
_eval("negatives", lambda a, u, h, n, c: n, "select cast(i as bigint) i, cast(j as bigint) j from neg")
_eval("cases", lambda a, u, h, n, c: c, "select cast(i as bigint) i, cast(j as bigint) j, is_holdout from cases")
_eval("random_scores", lambda a, u, h, n, c: rc.random_scores(c).drop("is_holdout"), f"select cast(i as bigint) i, cast(j as bigint) j, {unit_sql('i', 'j', 11)} score from cases")
_eval("popularity_scores", lambda a, u, h, n, c: rc.popularity_scores(c, rc.train_without(a, h)).select("i", "j", "score"), "select cast(c.i as bigint) i, cast(c.j as bigint) j, coalesce(f.s, 0)::double score from cases c left join (select j, count(*) s from train group by j) f on f.j = c.j")


def _one_step(s, d):
    a, _, held, _, case = evaluation(s, d)
    train = layout.written(rc.train_without(a, held))
    return (*ft.iterate(train, K, fc.Gaussian(), 1), case)


STEP_SQL = f"""with {TERM.replace('a as (', 'a0 as (')}, {eval_sql('a0')},
a as (select * from train), {start_sql()}, {update_sql('gaussian', 'H', 'w0', 'h0', '1', 'h1')}, {update_sql('gaussian', 'W', 'w0', 'h1', '2', 'w1')},
sc as (select c.i, c.j, c.is_holdout, coalesce(sum(p.v * q.v), 0) score from cases c left join w1 p on p.i = c.i left join h1 q on q.j = c.j and q.f = p.f group by all)"""
RANK_SQL = "rk as (select x.i, 1 + sum((x.score > o.score)::int) + 0.5 * sum((x.score = o.score)::int) rank from sc x join (select i, score from sc where is_holdout) o using (i) where not x.is_holdout group by x.i)"


@query("score_pairs", f"{STEP_SQL} select cast(i as bigint) i, cast(j as bigint) j, is_holdout, round(score, 8) score from sc")
def score_pairs(s, d):
    w, h, case = _one_step(s, d)
    return rc.score_pairs(w, h, case).withColumn("score", F.round("score", 8)).select("i", "j", "is_holdout", "score")


@query("mean_rank_gaussian", f"{STEP_SQL}, {RANK_SQL} select round(avg(rank), 6) mean_rank, count(*) cases from rk")
def mean_rank_gaussian(s, d):
    w, h, case = _one_step(s, d)
    return rc.mean_rank(rc.score_pairs(w, h, case)).withColumn("mean_rank", F.round("mean_rank", 6))


@query("holdout_rank", f"with {TERM}, {EVAL_SQL}, sc as (select i, j, is_holdout, {unit_sql('i', 'j', 11)} score from cases), {RANK_SQL} select cast(i as bigint) i, rank::double rank from rk")
def holdout_rank(s, d):
    return rc.holdout_rank(rc.random_scores(evaluation(s, d)[4]))


@query("mean_rank_random", f"with {TERM}, {EVAL_SQL}, sc as (select i, j, is_holdout, {unit_sql('i', 'j', 11)} score from cases), {RANK_SQL} select round(avg(rank), 6) mean_rank, count(*) cases from rk")
def mean_rank_random(s, d):
    return rc.mean_rank(rc.random_scores(evaluation(s, d)[4])).withColumn("mean_rank", F.round("mean_rank", 6))


@query("mean_rank_popularity", f"with {TERM}, {EVAL_SQL}, sc as (select c.i, c.j, c.is_holdout, coalesce(f.s, 0) score from cases c left join (select j, count(*) s from train group by j) f on f.j = c.j), {RANK_SQL} select round(avg(rank), 6) mean_rank, count(*) cases from rk")
def mean_rank_popularity(s, d):
    a, _, held, _, case = evaluation(s, d)
    return rc.mean_rank(rc.popularity_scores(case, rc.train_without(a, held))).withColumn("mean_rank", F.round("mean_rank", 6))


def _train(s, d, fixture="term"):
    a, _, held, _, case = evaluation(s, d, fixture)
    train = rc.train_without(a, held)
    return built(s, d, f"train of {fixture}", lambda: layout.written(dy.tfidf(train, norm="l2") if fixture == "term" else train)), case


@query("mean_rank_svd")
def mean_rank_svd(s, d):
    train, case = _train(s, d)
    return rc.mean_rank(rc.score_pairs(*rc.svd_factors(train, K), case))


def packed_evaluation(s, d):
    """(train, cases) of the same protocol over packed documents, where only the cells of the chosen users become rows; None without them."""
    packed = packed_terms(s, d)

    def make():
        n = packed.sizes["i"].astype(int)
        some = np.flatnonzero(n)
        chosen = some[np.lexsort((packed.ids["i"][some], -n[some]))][:USERS]
        users = s.createDataFrame([(int(packed.ids["i"][at]), int(n[at])) for at in chosen], "i long, n long")
        own = packed.pairs(chosen)
        held = layout.written(rc.holdout(own, users))
        case = layout.written(rc.cases(held, rc.negatives(own, users, len(packed.ids["j"]), NEG)))
        gone = held.select("i", "j").toArrow()
        train = packed.without(*(packed.places(key, gone[key].to_numpy()) for key in "ij"))
        layout.discard(own, held)
        return train, case

    return packed and built(s, d, "packed cases", make)


def packed_effectiveness(s, train, case, ranks, iterations, at):
    """Rows of ``effectiveness``: fits of all ranks go over the blocks together, then all decompositions do."""
    weights = train.weighted()
    cells = case.toArrow()
    i, j, held = (cells[name].to_numpy(zero_copy_only=False) for name in ("i", "j", "is_holdout"))
    rows_at, columns_at = train.places("i", i), train.places("j", j)
    mean = lambda scores: rc.mean_rank_of(i, held, scores)
    score = lambda w, h: mean(np.einsum("nk,nk->n", w[rows_at], h[columns_at]))
    found = {}

    def look(k):
        def run(t, w, h):
            if t in at:
                found[k, t] = score(w, h)

        return run

    pk.together(weights, [pk.gaussian_job(weights, k, iterations, look(k)) for k in ranks])
    svds = pk.together(weights, [pk.svd_job(weights, k) for k in ranks])
    rows = [("random", 0, 0, rc.mean_rank(rc.random_scores(case)).first()[0]), ("popularity", 0, 0, mean(train.sizes["j"][columns_at]))]
    for k, (u, values, v) in zip(ranks, svds, strict=True):
        rows += [("gaussian", k, t, found[k, t]) for t in sorted(at) if (k, t) in found]
        rows.append(("svd", k, 0, score(u * values, v)))
    return s.createDataFrame(rows, "method string, k int, iteration int, mean_rank double")


def effectiveness(s, d, fixture="term", ranks=(4, 10, 20), iterations=20, at=(1, 2, 5, 10, 20)):
    """(method, k, iteration, mean_rank): factors against SVD, popularity and random; one fit per rank, looked at on the way."""
    packed = packed_evaluation(s, d) if fixture == "term" else None
    if packed and max(len(x) for x in packed[0].ids.values()) * 8 * max(ranks) <= pk.FACTOR_BYTES:
        return packed_effectiveness(s, *packed, ranks, iterations, at)
    train, case = _train(s, d, fixture)
    mean = lambda scores: rc.mean_rank(scores).first()[0]
    rows = [("random", 0, 0, mean(rc.random_scores(case))), ("popularity", 0, 0, mean(rc.popularity_scores(case, train)))]
    for k in ranks:
        def look(t, w, h, k=k):
            if t in at:
                rows.append(("gaussian", k, t, mean(rc.score_pairs(w, h, case))))

        layout.discard(*ft.fit(train, k, fc.Gaussian(), iterations, callback=look)[:2])
        rows.append(("svd", k, 0, mean(rc.score_pairs(*rc.svd_factors(train, k), case))))
    return s.createDataFrame(rows, "method string, k int, iteration int, mean_rank double")


query("effectiveness_sweep")(lambda s, d: effectiveness(s, d, ranks=(4, 10), at=(1, 5, 10, 20)))
query("effectiveness_null")(lambda s, d: effectiveness(s, d, "buy", (10,), 10, (1, 5, 10)))

#: Scores of the random baseline ranked, as a distribution.
_RK = f"with {TERM}, {EVAL_SQL}, sc as (select i, j, is_holdout, {unit_sql('i', 'j', 11)} score from cases), "


@query("rank_percentiles", f"{_RK}rk as (select x.i, 1 + sum((x.score > o.score)::int) + 0.5 * sum((x.score = o.score)::int) rank from sc x join (select i, score from sc where is_holdout) o using (i) where not x.is_holdout group by x.i) select round(quantile_cont(rank::double, 0.25), 6) p25, round(quantile_cont(rank::double, 0.5), 6) p50, round(quantile_cont(rank::double, 0.75), 6) p75 from rk")
def rank_percentiles(s, d):
    ranks = rc.holdout_rank(rc.random_scores(evaluation(s, d)[4]))
    return ranks.agg(*[F.round(F.percentile("rank", q), 6).alias(f"p{int(100 * q)}") for q in (0.25, 0.5, 0.75)])


@query("size_value_correlation", f"with {BUY}, t as (select i, sum(a) total, count(*) n from a group by i) select round(corr(total, n), 9) r from t")
def size_value_correlation(s, d):
    return purchases(s, d).groupBy("i").agg(F.sum("a").alias("total"), F.count("*").alias("n")).agg(F.round(F.corr("total", "n"), 9).alias("r"))


@query("svd_singular_values")
def svd_values(s, d):
    packed = packed_terms(s, d)
    if packed:
        _, values, _ = pk.svd(packed.weighted(), K, 8)
    else:
        a = layout.written(dy.tfidf(terms(s, d), norm="l2"))
        _, values, _ = rc.svd_fit(a, K, 8)
        layout.discard(a)
    return s.createDataFrame([(f, float(v)) for f, v in enumerate(values)], "f int, value double")


@query("svd_scores")
def svd_scores(s, d):
    train, case = _train(s, d)
    return rc.score_pairs(*rc.svd_factors(train, K), case)


ONE_SQL = f"with {TERM},\n{start_sql()},\n{update_sql('gaussian', 'H', 'w0', 'h0', '1', 'h1')},\n{update_sql('gaussian', 'W', 'w0', 'h1', '2', 'w1')}"


def _one(s, d):
    a = terms(s, d)
    return (a, *ft.iterate(a, K, fc.Gaussian(), 1))


@query("top_members", f"{ONE_SQL} select f, cast(j as bigint) j, rank from (select f, j, cast(row_number() over (partition by f order by v desc, j) as integer) rank from h1) where rank <= 5")
def top_members(s, d):
    return rc.top_members(_one(s, d)[2], "j", "h").select("f", "j", "rank")


ASSIGN_SQL = "cl as (select i, cast(arg_min(f, (-v, f)) as integer) cluster from w1 group by i)"


@query("assign_cluster", f"{ONE_SQL}, {ASSIGN_SQL} select cast(i as bigint) i, cluster from cl")
def assign_cluster(s, d):
    return rc.assign(_one(s, d)[1], "i", "w")


@query("language_purity", f"{ONE_SQL}, {ASSIGN_SQL}, t as (select distinct doc_id, dense_rank() over (order by doc_id) - 1 i from term), c as (select cluster, lang, count(*) n from cl join t using (i) join documents using (doc_id) group by all), b as (select cluster, max(n) best, sum(n) al from c group by cluster) select round(sum(best) / sum(al), 9) purity from b")
def language_purity(s, d):
    a, rows, _ = indexed_terms(s, d)
    w, _ = ft.iterate(a, K, fc.Gaussian(), 1)
    truth = rows.join(table(s, d, "documents").select("doc_id", "lang"), "doc_id").select("i", "lang")
    return rc.purity(rc.assign(w, "i", "w"), truth, "i", "lang").select(F.round("purity", 9).alias("purity"))


@query("language_purity_converged")
def language_purity_converged(s, d):
    """(k, purity) after 50 iterations at the rank that was surveyed best."""
    packed = packed_terms(s, d)
    if packed:
        rows, w = packed.documents(), packed.frame("i", "w", pk.gaussian(packed, 8, 50)[0])
    else:
        a, rows, _ = indexed_terms(s, d)
        w, _, _ = ft.fit(a, 8, fc.Gaussian(), 50)
    truth = rows.join(table(s, d, "documents").select("doc_id", "lang"), "doc_id").select("i", "lang")
    return rc.purity(rc.assign(w, "i", "w"), truth, "i", "lang").select(F.lit(8).alias("k"), "purity")


@query("quality_by_factor", f"{ONE_SQL}, {ASSIGN_SQL}, t as (select distinct doc_id, dense_rank() over (order by doc_id) - 1 i from term) select cluster, round(avg(quality), 9) quality, count(*) n from cl join t using (i) join labels using (doc_id) group by cluster")
def quality_by_factor(s, d):
    _, rows, _ = indexed_terms(s, d)
    x = rc.assign(_one(s, d)[1], "i", "w").join(rows, "i").join(table(s, d, "labels"), "doc_id")
    return x.groupBy("cluster").agg(F.round(F.avg("quality"), 9).alias("quality"), F.count("*").alias("n"))


EVERY = 100


@query("recommend_top", f"{ONE_SQL}, u as (select distinct i from a where i % {EVERY} = 0), p as (select w1.i, h1.j, sum(w1.v * h1.v) score from w1 semi join u using (i) join h1 using (f) group by all), q as (select p.* from p anti join a on a.i = p.i and a.j = p.j) select cast(i as bigint) i, cast(j as bigint) j, round(score, 8) score, rank from (select i, j, score, cast(row_number() over (partition by i order by score desc, j) as integer) rank from q) where rank <= 5")
def recommend_top(s, d):
    """The five best columns of every row whose id is divisible by 100."""
    packed = packed_terms(s, d)
    if packed:
        return pk.recommend(packed, *pk.gaussian(packed, K, 1), EVERY).withColumn("score", F.round("score", 8))
    a, w, h = _one(s, d)
    users = a.where(F.col("i") % EVERY == 0).select("i").distinct()
    return rc.recommend(w, h, a, users).withColumn("score", F.round("score", 8))


HOST_A = f"n as (select count(*) n from pages), l as (select user_id, {HOST_SQL} host from events, n join pages on page_id = {ITEM} % n.n), hc as (select user_id, host, cast(count(*) as double) a from l group by all), a as (select dense_rank() over (order by user_id) - 1 i, dense_rank() over (order by host) - 1 j, a from hc)"


@query("related_sites", f"with {HOST_A},\n{start_sql()},\n{update_sql('gaussian', 'H', 'w0', 'h0', '1', 'h1')}, un as (select j, f, v / greatest(sqrt(sum(v * v) over (partition by j)), 1e-12) v from h1), pr as (select p.j, q.j other, sum(p.v * q.v) cosine from un p join un q on p.f = q.f and p.j <> q.j group by all) select cast(j as bigint) j, cast(other as bigint) other, round(cosine, 8) cosine, rank from (select j, other, cosine, cast(row_number() over (partition by j order by cosine desc, other) as integer) rank from pr) where rank <= 3")
def related_sites(s, d):
    a, _, cols = built(s, d, "site", lambda: dy.index_dyads(count_user_sites(s, d), "user_id", "host"))
    h = layout.written(fc.update(a, *fc.start(a, K), "H", fc.Gaussian(), K))
    return rc.related_columns(h, cols, 3).withColumn("cosine", F.round("cosine", 8))


query("count_source_terms", "with tok as (select source, unnest(regexp_extract_all(lower(text), '[a-z]+')) term from documents) select source, term, cast(count(*) as double) a from tok group by all")(lambda s, d: dy.count_dyads(table(s, d, "documents").select("source", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(dy.WORD), F.lit(0))).alias("term")), "source", "term"))
query("count_customer_suppliers", "select o_custkey, l_suppkey, cast(count(*) as double) a from orders join lineitem on o_orderkey = l_orderkey group by all")(raw_suppliers)
query("count_conversation_terms", "with tok as (select conv_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) term from conversations) select conv_id, term, cast(count(*) as double) a from tok group by all")(lambda s, d: dy.count_dyads(table(s, d, "conversations").select("conv_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(dy.WORD), F.lit(0))).alias("term")), "conv_id", "term"))
query("count_clicked_urls", f"with n as (select count(*) n from pages), l as (select user_id, url from events, n join pages on page_id = {ITEM} % n.n where event_type = 'click') select user_id, url, cast(count(*) as double) a from l group by all")(lambda s, d: dy.count_dyads(dy.browse_log(table(s, d, "events").where("event_type = 'click'"), table(s, d, "pages")), "user_id", "url"))


@query("fold_in_benchmark", f"""{ONE_SQL}, voc as (select distinct term, dense_rank() over (order by term) - 1 j from term),
btok as (select item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) term from benchmark), ba as materialized (select item_id i, j, cast(count(*) as double) a from btok join voc using (term) group by all),
gq as materialized (select p.f p, q.f q, sum(p.v * q.v) c from h1 p join h1 q using (j) group by all), b0 as materialized (select i, f, 0.1 + {unit_sql('i', 'f', 1)} v from (select distinct i from ba), (select cast(range as integer) f from range({K}))),
bx as (select ba.i, h1.f, sum(ba.a * h1.v) x from ba join h1 using (j) group by all), bz as (select b0.i, gq.p f, sum(gq.c * b0.v) y from b0 join gq on gq.q = b0.f group by all)
select cast(b0.i as bigint) i, b0.f, round(b0.v * x / greatest(y, 1e-12), 8) v from b0 join bx using (i, f) join bz using (i, f)""")
def fold_in_benchmark(s, d):
    """Vectors of the benchmark's passages against the documents' terms."""
    _, _, h = _one(s, d)
    cols = indexed_terms(s, d)[2]
    tokens = table(s, d, "benchmark").select("item_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(dy.WORD), F.lit(0))).alias("term"))
    new = dy.count_dyads(tokens, "item_id", "term").join(cols, "term").select(F.col("item_id").alias("i"), "j", "a")
    return long(ft.fold_in(new, h, fc.Gaussian(), K), "i", "w", 8)


@query("fold_in", f"{ONE_SQL}, {update_sql('gaussian', 'W', 'w0', 'h1', '3', 'o')} select cast(i as bigint) i, f, round(v, 9) v from o")
def fold_in(s, d):
    a, _, h = _one(s, d)
    return long(ft.fold_in(a, h, fc.Gaussian(), K), "i", "w")


@query("warm_start", f"with {BUY},\n{start_sql()} select cast(j as bigint) j, cast(range as integer) f, round(case when j % 2 = 0 then 1.0 else 0.1 + {unit_sql('j', 'range', 2)} end, 9) v from (select distinct j from a), range({K})")
def warm_start(s, d):
    a, _, h = begin("buy", s, d)
    old = h.where("j % 2 = 0").select("j", F.array_repeat(F.lit(1.0), K).alias("h"))
    return long(ft.warm_start(old, a, "j", "h", K, 2), "j", "h")


# ---------------------------------------------------------------- scaling, costs, relations

PERIODS = [("p1", "1996-01-01"), ("p2", "1997-01-01"), ("p3", "1998-01-01"), ("p4", "1999-01-01"), ("p5", "2100-01-01")]
PERIOD_SQL = "per as (select * from (values " + ", ".join(f"('{p}', timestamp '{t}')" for p, t in PERIODS) + ") t(period, until))"


def _period(s, d):
    bounds = s.createDataFrame(PERIODS, "period string, until string").withColumn("until", F.col("until").cast("timestamp"))
    both = table(s, d, "orders").join(table(s, d, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return dy.period_dyads(both, "o_orderdate", "o_custkey", "l_partkey", bounds)


query("period_dyads", f"with {PERIOD_SQL} select period, o_custkey, l_partkey, count(*)::double a from orders join lineitem on o_orderkey = l_orderkey join per on o_orderdate < until group by 1, 2, 3")(_period)
query("period_growth", f"with {PERIOD_SQL}, x as (select period, o_custkey, l_partkey from orders join lineitem on o_orderkey = l_orderkey join per on o_orderdate < until group by 1, 2, 3) select period, count(*) nonzeros from x group by 1")(lambda s, d: _period(s, d).groupBy("period").agg(F.count("*").alias("nonzeros")))

# Iterations and minutes of the published sweep.
SWEEP = ((1, 89), (2, 180), (3, 233), (6, 419))
SWEEP_SQL = "p as (select x::double x, y::double y from (values " + ", ".join(map(str, SWEEP)) + ") t(x, y)), q as (select x, y / (select arg_min(y, x) from p) y from p)"


def points(s, rows=SWEEP):
    return s.createDataFrame([(float(x), float(y)) for x, y in rows], "x double, y double")


query("normalised_slope", f"with {SWEEP_SQL} select round(regr_slope(y, x), 9) slope from q")(lambda s, d: mt.normalised_slope(points(s)).select(F.round("slope", 9).alias("slope")))
query("growth_ratio", f"with {SWEEP_SQL} select x, y ratio from q")(lambda s, d: mt.growth(points(s)))
query("speedup", f"with {SWEEP_SQL} select x, 1 / y speedup from q")(lambda s, d: mt.speedup(points(s)))
query("linear_fit", f"with {SWEEP_SQL} select round(regr_slope(y, x), 6) slope, round(regr_intercept(y, x), 6) intercept, round(regr_r2(y, x), 9) r2 from p")(lambda s, d: mt.linear_fit(points(s)).select(F.round("slope", 6).alias("slope"), F.round("intercept", 6).alias("intercept"), F.round("r2", 9).alias("r2")))

def cost_sql(plan, k=K, p=8):
    """The cost model of a plan as SQL over the shape (m, n, nnz)."""
    vector, side = 8 + 8 * k, max(1, round(p**0.5))
    sent = {"broadcast": f"least(nnz, {p} * n)", "colocated": f"least(nnz, {p} * n)", "grid": f"(least(nnz, m * {side}) + least(nnz, n * {side}))"}.get(plan)
    records, size = {
        "shuffle": ("2 * nnz + m", f"24 * nnz + (m + nnz) * {vector}"),
        "broadcast": (f"m * {p} + {sent}", f"m * {vector} * {p} + {sent} * {vector}"),
        "colocated": (sent, f"{sent} * {vector}"),
        "grid": (sent, f"{sent} * {vector}"),
        "long": (f"nnz * {k}", f"nnz * {k} * 24"),
        "factor_major": (f"nnz * {k} + m * {k}", f"(nnz * 28 + m * 20) * {k}"),
    }[plan]
    last = "0" if plan == "colocated" else "2 * n"
    return f"""with {BUY}, sh as (select cast(max(i) + 1 as bigint) m, cast(max(j) + 1 as bigint) n, count(*) nnz from a)
select 'numerator' component, cast({records} as bigint) records, cast({size} as bigint) bytes, cast(2 * nnz * {k} as bigint) flops from sh
union all select 'denominator', {p * k * k}, {8 * p * k * k}, cast((m + n) * {k * k} as bigint) from sh
union all select 'ratio', cast({last} as bigint), cast({last} * {vector} as bigint), cast(2 * n * {k} as bigint) from sh"""


for _plan in ("shuffle", "broadcast", "colocated", "grid", "long", "factor_major"):

    def _cost(s, d, plan=_plan):
        x = layout.stats(purchases(s, d))
        return s.createDataFrame(layout.cost_rows(x["m"], x["n"], x["nnz"], K, 8, plan), "component string, records long, bytes long, flops long")

    query(f"cost_model_{_plan}", cost_sql(_plan))(_cost)


@query("max_parallelism", f"with {BUY} select 'short_axis' layout, cast(max(j) + 1 as bigint) tasks from a union all select 'long_axis', {K}")
def max_parallelism(s, d):
    x = layout.stats(purchases(s, d))
    return s.createDataFrame([("short_axis", layout.max_parallelism("shuffle", x["m"], x["n"], K)), ("long_axis", layout.max_parallelism("factor_major", x["m"], x["n"], K))], "layout string, tasks long")


@query("breakdown")
def breakdown(s, d):
    a, w, h = begin("buy", s, d)
    return mt.breakdown(a, w, h, K)


@query("job_metrics")
def job_metrics(s, d):
    """(component, metric, value) of one iteration over the purchases."""
    return ex.job_figures(s, purchases(s, d), K)


@query("size_on_disk")
def size_on_disk(s, d):
    """(nonzeros, bytes) of the indexed purchases."""
    a = purchases(s, d)
    return s.createDataFrame([(a.count(), mt.size_on_disk(s, a.scratch_path))], "nonzeros long, bytes long")


def _period_cells(s, d):
    return _period(s, d).select("period", F.col("o_custkey").alias("i"), F.col("l_partkey").alias("j"), "a")


query("component_cost")(lambda s, d: ex.component_cost(s))
query("time_by_nonzeros")(lambda s, d: ex.time_by_nonzeros(s))
query("time_by_rank")(lambda s, d: ex.time_by_rank(s, m=1 << 12, n=1 << 11))
query("time_by_tasks")(lambda s, d: ex.time_by_tasks(s, m=1 << 12, n=1 << 11))
query("time_by_iterations")(lambda s, d: ex.time_by_iterations(s, purchases(s, d)))
query("time_by_purchase_rank")(lambda s, d: ex.time_by_real_rank(s, purchases(s, d)))
query("time_by_period")(lambda s, d: ex.time_by_period(s, layout.written(_period_cells(s, d)), [p for p, _ in PERIODS]))
query("library_growth")(lambda s, d: ex.library_growth(s))
query("extrapolated_cost")(lambda s, d: ex.extrapolated(s))

RANGES = [(p, lo, hi) for (p, hi), lo in zip(PERIODS, ["1900-01-01"] + [t for _, t in PERIODS[:-1]], strict=True)]


@query("range_periods", "with per as (select * from (values " + ", ".join(f"('{p}', timestamp '{lo}', timestamp '{hi}')" for p, lo, hi in RANGES) + ") t(period, since, until)) select period, o_custkey, l_partkey, count(*)::double a from orders join lineitem on o_orderkey = l_orderkey join per on o_orderdate >= since and o_orderdate < until group by 1, 2, 3")
def range_periods(s, d):
    bounds = s.createDataFrame(RANGES, "period string, since string, until string").withColumns({c: F.col(c).cast("timestamp") for c in ("since", "until")})
    both = table(s, d, "orders").join(table(s, d, "lineitem").select("l_orderkey", "l_partkey"), F.col("o_orderkey") == F.col("l_orderkey"))
    return dy.period_cells(both, "o_orderdate", "o_custkey", "l_partkey", bounds)


@query("sql_surface", long_sql(BUY, "o as (select j, cast(0 as integer) f, sum(v * v) v from h0 group by j)", "o", "j"))
def sql_surface(s, d):
    """Vector functions called from SQL text."""
    vc.register_functions(s)
    begin("buy", s, d)[2].createOrReplaceTempView("factor_h")
    return s.sql("select j, 0 as f, round(vec_dot(h, h), 9) as v from factor_h")


@query("table_function_words", "select doc_id, count(*) n from (select doc_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) w from documents) group by 1")
def table_function_words(s, d):
    """Words by a table function in SQL text."""
    vc.register_functions(s)
    table(s, d, "documents").select("doc_id", "text").createOrReplaceTempView("texts")
    return s.sql("select doc_id, count(*) as n from texts, lateral words_of(text) group by doc_id")


@query("aggregate_function_sums", ORACLE["numerator_gaussian_h"])
def aggregate_function_sums(s, d):
    """The numerator by a grouped aggregate in Python, an ablation."""
    a, w, _ = begin("buy", s, d)
    scaled = a.join(w, "i").select("j", F.transform("w", lambda x: x * F.col("a")).alias("v"))
    return long(scaled.groupBy("j").agg(vc.vec_sum()("v").alias("x")), "j", "x", 6)


@query("bucketed_numerator", ORACLE["numerator_gaussian_h"])
def bucketed_numerator(s, d):
    """The numerator over bucketed tables: one exchange, of partial sums."""
    a, w, h = begin("buy", s, d)
    base = layout.folder(s)
    cells = dy.write_bucketed(a, "bucketed_cells", "i", 8, f"{base}/bucketed_cells")
    rows = dy.write_bucketed(w, "bucketed_rows", "i", 8, f"{base}/bucketed_rows")
    return long(fc.numerator(cells, rows, h, "H", fc.Gaussian(), K, "colocated"), "j", "x", 6)


query("vector_arithmetic", f"with {BUY},\n{start_sql()} select cast(j as bigint) j, f, round(v + 2 * v, 9) s, round(v * 3 * v, 9) m, round(v / (2 * v), 9) d from h0")(
    lambda s, d: begin("buy", s, d)[2]
    .select("j", F.posexplode(F.arrays_zip(vc.vec_add("h", vc.vec_scale("h", 2.0)).alias("s"), vc.vec_mul(vc.vec_scale("h", 3.0), "h").alias("m"), vc.vec_div("h", vc.vec_scale("h", 2.0)).alias("d"))).alias("f", "z"))
    .select(F.col("j").cast("long").alias("j"), F.col("f").cast("int").alias("f"), *[F.round(F.col("z")[c], 9).alias(c) for c in "smd"])
)


def _sales(s, d):
    x = table(s, d, "orders").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    x = x.join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(table(s, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    return x.join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 nations


SALES_SQL = "orders join lineitem on o_orderkey = l_orderkey join customer on o_custkey = c_custkey join part on l_partkey = p_partkey join nation on c_nationkey = n_nationkey"
query("rollup_nation_brand", f"select n_name, p_brand, count(*) n from {SALES_SQL} group by rollup (n_name, p_brand)")(lambda s, d: _sales(s, d).rollup("n_name", "p_brand").agg(F.count("*").alias("n")))
query("cube_segment_brand", f"select c_mktsegment, p_brand, count(*) n from {SALES_SQL} group by cube (c_mktsegment, p_brand)")(lambda s, d: _sales(s, d).cube("c_mktsegment", "p_brand").agg(F.count("*").alias("n")))
query("grouping_sets_dyads", f"select n_name, c_mktsegment, count(*) n from {SALES_SQL} group by grouping sets ((n_name), (c_mktsegment))")(lambda s, d: _sales(s, d).groupingSets([["n_name"], ["c_mktsegment"]], "n_name", "c_mktsegment").agg(F.count("*").alias("n")))
query("pivot_events", "select user_id, count(*) filter (event_type = 'click') click, count(*) filter (event_type = 'view') \"view\" from events where event_type in ('click', 'view') group by 1")(lambda s, d: table(s, d, "events").where("event_type in ('click', 'view')").groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0))


def _parts_of(s, d, cond):
    return table(s, d, "orders").where(cond).select("o_custkey").distinct()


OLD, NEW = "o_orderdate < timestamp '1998-01-01'", "o_orderdate >= timestamp '1998-01-01'"
query("set_union", f"select o_custkey from orders where {OLD} union select o_custkey from orders where {NEW}")(lambda s, d: _parts_of(s, d, OLD).union(_parts_of(s, d, NEW)).distinct())
query("set_intersect", f"select o_custkey from orders where {OLD} intersect select o_custkey from orders where {NEW}")(lambda s, d: _parts_of(s, d, OLD).intersect(_parts_of(s, d, NEW)))
query("set_except", f"select o_custkey from orders where {NEW} except select o_custkey from orders where {OLD}")(lambda s, d: _parts_of(s, d, NEW).exceptAll(_parts_of(s, d, OLD)))
query("semi_users", f"select c_custkey, c_name from customer semi join (select o_custkey from orders where {OLD}) o on o_custkey = c_custkey")(lambda s, d: table(s, d, "customer").join(_parts_of(s, d, OLD), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey", "c_name"))
query("anti_users", f"select c_custkey, c_name from customer anti join (select o_custkey from orders where {NEW}) o on o_custkey = c_custkey")(lambda s, d: table(s, d, "customer").join(_parts_of(s, d, NEW), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey", "c_name"))


def plain_times(frame):
    """Times without a zone, as the log has them."""
    return frame.withColumns({c: F.col(c).cast("timestamp_ntz") for c, kind in frame.dtypes if kind == "timestamp"})


def _stream(s, d):
    return gr.source(s, f"{d}/events.parquet")


query("stream_counts", f"select user_id, {ITEM} item, count(*) n from events group by 1, 2")(lambda s, d: gr.replay(gr.counts(_stream(s, d))))
query("stream_windows", "select to_timestamp(floor(epoch(ts) / 604800) * 604800)::timestamp start, event_type, count(*) n from events group by 1, 2")(lambda s, d: plain_times(gr.replay(gr.windows(_stream(s, d)))))
query("stream_dwell", "select user_id, count(*) events, min(ts) \"first\", max(ts) \"last\" from events group by 1")(lambda s, d: plain_times(gr.replay(gr.dwell_sums(_stream(s, d)))))
query("stream_sessions", "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 2 hours then 0 else 1 end b from events), t as (select user_id, ts, sum(b) over (partition by user_id order by ts) k from g) select user_id, min(ts) start, count(*) n from t group by user_id, k")(lambda s, d: plain_times(gr.replay(gr.sessions(_stream(s, d)))))


@query("merged_counts", f"select user_id, {ITEM} item, count(*) n from events group by 1, 2")
def merged_counts(s, d):
    """Counts of the older part of the log, with those of the newer part added by key."""
    log = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    cut = F.lit(log.agg(F.max("ts") - F.expr("interval 10 days")).first()[0])
    return gr.merge_counts(gr.counts(log.where(F.col("ts") < cut)), gr.counts(log.where(F.col("ts") >= cut)))


query("stream_dwell_state", "select user_id, count(*) events, round((epoch_us(max(ts)) - epoch_us(min(ts))) / 1e6, 6) as seconds from events group by 1")(lambda s, d: gr.replay_updates(gr.dwell_state(_stream(s, d)), ["user_id"]).withColumn("seconds", F.round("seconds", 6)))


@query("stream_once", "select user_id, event_type, count(*) n from events group by 1, 2")
def stream_once(s, d):
    """The log fed twice, repeats dropped within the watermark."""
    log = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    fed = gr.once(gr.in_batches(s, [log, log], gr.LATE), ["event_id"])
    kept = gr.replay_appended(fed.select("event_id", "user_id", "event_type", "ts"))
    return kept.groupBy("user_id", "event_type").agg(F.count("*").alias("n"))


LATE_SQL = """b as (select max(ts) - interval 15 day cut, max(ts) - interval 16 day mark from events),
on_time as (select ts from events, b where ts >= cut), late as (select ts from events, b where ts < cut and to_timestamp((floor(epoch(ts) / 86400) + 1) * 86400)::timestamp > (select max(ts) - interval 20 day from events))"""


@query("stream_late_rows", f"with {LATE_SQL} select to_timestamp(floor(epoch(ts) / 86400) * 86400)::timestamp start, count(*) n from (select * from on_time union all select * from late) group by 1")
def stream_late_rows(s, d):
    """Daily counts when the older half of the log comes second: days behind the watermark stay out."""
    log = table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp")).select("ts")
    newest, cut = log.agg(F.max("ts") - F.expr("interval 5 days"), F.max("ts") - F.expr("interval 15 days")).first()
    t = F.col("ts")
    # rows are late by the watermark that the batch before the last one set
    fed = gr.in_batches(s, [log.where(t >= F.lit(newest)), log.where((t >= F.lit(cut)) & (t < F.lit(newest))), log.where(t < F.lit(cut))], "20 days")
    daily = fed.groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")
    return plain_times(gr.replay_updates(daily, ["start"]))


def flagship(spark, sf_dir):
    """One Gaussian half-update of the item factors over all purchases."""
    return QUERIES["update_gaussian_h"](spark, sf_dir)
