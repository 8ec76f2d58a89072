"""Queries for accuracy measures, worked examples and the experiment workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from ..functions.scores import score


from ..model import MEASURES, MONDAY_EIGHT, SUNDAY_MORNING, Query, TimeWindow
from ..operators import areas as A
from ..operators import baselines as B
from ..operators import counting as K
from ..operators import evaluate as E
from ..operators import index as I
from ..operators import ranking as R
from ..operators import retrieve as V
from ..operators.cluster import optics
from ..operators.partition import GRID, GridPartition, QuadKeyPartition
from ..plans import planner
from ..sources.posts import EVENT_TYPES, gold, load_posts, points_of_interest, table
from ..sources.scratch import cut
from . import sqltext as S
from .registry import query

NATIONS = tuple(f"nation{i}" for i in (0, 3, 7, 10, 13, 17, 20, 24))
BRANDS = tuple(f"brand{i}" for i in range(16, 21))
TONGUES = ("the", "und", "les", "los")


def union(frames):
    return reduce(lambda a, b: a.unionByName(b), frames)


def results(spark, d, kind, words, measures=MEASURES, windows=(("", None),), least=5):
    """(query_id, measure, cell, k, n, score) of step one for each word, window and measure; one pass over the posts."""
    asked = {w + label: Query((w,), window, min_relevant=least) for label, window in windows for w in words}
    return A.search_batch(load_posts(spark, d, kind), asked, measures)


def results_sql(kind: str, words, measures=MEASURES, windows=(("", "true"),), least: int = 5, name: str = "res") -> str:
    """CTE with the same rows as ``results``."""
    parts = []
    for label, where in windows:
        for w in words:
            for m in measures:
                hit = f"({S.has(w)} and {where})"
                parts.append(f"(with {S.scored(m, hit, least=least)}, {S.kept()} select '{w + label}' as query_id, '{m}' as measure, cell, k, score from r)")
    return f"{S.posts(kind)}, {name} as materialized (" + " union all ".join(parts) + ")"


def gold_for(spark, label=""):
    g = gold(spark)
    return g if not label else g.withColumn("query_id", F.concat("query_id", F.lit(label)))


_BOX = "((cell - 1) % 100) * 3000 as cx, ((cell - 1) // 100) * 3000 as cy"
MARKED = f"""{S.GOLD}, mk as (
    select res.*, exists (select 1 from gold g where (g.query_id = res.query_id or g.query_id || '@w' = res.query_id) and cx < g.x1 and g.x0 < cx + 3000 and cy < g.y1 and g.y0 < cy + 3000) as hit
    from (select *, {_BOX} from res) as res)"""
_PRECISION = "select query_id, measure, count(*) filter (where hit) as hits, count(*) as returned from mk group by query_id, measure"

FIVE = tuple(EVENT_TYPES)
WEEKEND = TimeWindow.weekdays(5, 6)


@query("precision_cells", f"with {results_sql('E', FIVE)}, {MARKED} {_PRECISION}")
def _(spark, d):
    return E.precision(E.marked_cells(results(spark, d, "E", FIVE), gold(spark))).drop("precision")


@query(
    "precision_at_k",
    f"""with {results_sql('E', FIVE, ('hm',))}, {MARKED}, pl as (select *, row_number() over (partition by query_id, measure order by score desc, cell) as place from mk)
    select query_id, measure, count(*) filter (where hit) as hits, count(*) as returned from pl where place <= 3 group by query_id, measure""",
)
def _(spark, d):
    return E.precision_at(E.marked_cells(results(spark, d, "E", FIVE, ("hm",)), gold(spark)), 3).drop("precision")


_SOUGHT = ("click", "purchase", "k7", "nowhere")


@query(
    "lenient_precision",
    f"""with {S.posts('E')}, {S.GOLD}, q as (select unnest({list(_SOUGHT)}) as query_id)
    select q.query_id, coalesce(max(case when g.query_id is not null then 1 else 0 end), 0)::int as hits from q left join p on list_contains(terms, q.query_id)
    left join gold g on g.query_id = q.query_id and x >= x0 and x < x1 and y >= y0 and y < y1 group by q.query_id""",
)
def _(spark, d):
    """The ordinary map search over posts as named points: a word without a box and one without a post have no hit."""
    asked = spark.createDataFrame([(w,) for w in _SOUGHT], "query_id string")
    places = load_posts(spark, d, "E").select(F.col("post_id").alias("poi_id"), F.col("content").alias("name"), "x", "y")
    found = union([B.poi_search(places, (w,)).select(F.lit(w).alias("query_id"), "x", "y", F.lit(True).alias("relevant")) for w in _SOUGHT])
    return asked.join(E.lenient_precision(found, gold(spark)), "query_id", "left").na.fill(0)


@query("judged_precision", f"with {results_sql('E', FIVE, ('hm', 'gr'))}, {MARKED} {_PRECISION}")
def _(spark, d):
    """Judgments are cells that overlap an annotated rectangle; the hub and other cells have none."""
    found = cut(results(spark, d, "E", FIVE, ("hm", "gr")), "results")
    judged = E.marked_cells(found, gold(spark)).select("query_id", "cell", F.col("right").alias("relevant")).distinct()
    return E.judged_precision(found, judged).drop("precision")


def table_sql(cte: str) -> str:
    cols = ", ".join(f"round(avg(hits::double / returned) filter (where measure = '{m}'), 9) as {m}" for m in MEASURES)
    return f"with {cte}, {MARKED}, pq as ({_PRECISION}) select query_id, {cols} from pq group by query_id union all select 'average', {cols} from pq"


query("precision_table", table_sql(results_sql("E", FIVE)))(lambda s, d: E.average_table(E.precision(E.marked_cells(results(s, d, "E", FIVE), gold(s)))))


@query(
    "recall_cells",
    f"""with {results_sql('E', FIVE, ('hm', 'lr'))}, {S.GOLD}, f as (
      select query_id, measure, count(distinct poly_id) filter (where cx < x1 and x0 < cx + 3000 and cy < y1 and y0 < cy + 3000) as hits, count(distinct poly_id) as planted
      from (select *, {_BOX} from res) join gold using (query_id) group by query_id, measure) select * from f""",
)
def _(spark, d):
    return E.recall(results(spark, d, "E", FIVE, ("hm", "lr")), gold(spark))


_PAIRS = "select pair, common, n1 - common as only_left, n2 - common as only_right from (select a.measure || '-' || b.measure as pair, (select count(*) from res x join res y using (cell) where x.measure = a.measure and y.measure = b.measure) as common, a.n as n1, b.n as n2 from (select measure, count(*) as n from res group by 1) a join (select measure, count(*) as n from res group by 1) b on a.measure < b.measure)"
for _name in ("measure_overlap", "w5_overlap"):
    query(_name, f"with {results_sql('E', ('purchase',), ('gr', 'hm', 'lr'))} {_PAIRS}")(
        lambda s, d: E.overlap(results(s, d, "E", ("purchase",), ("gr", "hm", "lr")).select("measure", "cell"))
    )


# worked examples

_URGENT = "count(*) filter (where o_orderpriority = '1-URGENT')"


def _urgent():
    return F.count_if(F.col("o_orderpriority") == "1-URGENT")


@query(
    "ex_fig5",
    f"""with v as (select c_nationkey as cell, {_URGENT} as k, count(*) as n from orders join customer on o_custkey = c_custkey group by 1), t as (select sum(k)::double as tot from v)
    select cell, round(k / tot, 9) as gr, round(k::double / n, 9) as lr, round(2.0::double * k / (n + tot), 9) as hm from v, t where k > 0""",
)
def _(spark, d):
    """Nations as areas: urgent orders of all orders."""
    orders = table(spark, d, "orders").join(table(spark, d, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    cells = R.with_totals(orders.groupBy(F.col("c_nationkey").alias("cell")).agg(_urgent().alias("k"), F.count(F.lit(1)).alias("n")))
    k, n, tot, N = (F.col(c).cast("double") for c in ("k", "n", "tot", "total"))
    return cells.select("cell", *(F.round(score(m, k, n, tot, N), 9).alias(m) for m in ("gr", "lr", "hm")))


@query(
    "ex_binomial",
    f"""with c as (select o_custkey, {_URGENT} as k, count(*) as n from orders group by o_custkey), t as (select sum(k)::double as tot, sum(n)::double as total from c),
    v as (select distinct n, k from c)
    select n, k, case when k = 0 or tot >= total then 0.0 else round(1 - {S.TAIL}, 5) end as bt from v, t""",
)
def _(spark, d):
    """Every pair of counts that a customer has, urgent orders of all orders, against the share of urgent ones."""
    cells = table(spark, d, "orders").groupBy("o_custkey").agg(_urgent().alias("k"), F.count(F.lit(1)).alias("n"))
    totals = cells.agg(F.sum("k").cast("double").alias("tot"), F.sum("n").cast("double").alias("total"))
    k, n = F.col("k").cast("double"), F.col("n").cast("double")
    return cells.select("n", "k").distinct().crossJoin(F.broadcast(totals)).select("n", "k", F.round(score("bt", k, n, F.col("tot"), F.col("total")), 5).alias("bt"))


@query(
    "ex_index",
    """with c as (select l_suppkey as cell, count(*) filter (where l_returnflag = 'R') as k, count(*) as n from lineitem where l_suppkey is not null group by 1), t as (select sum(k)::double as tot from c)
    select cell, round(k / tot, 9) as gr, round(k::double / n, 9) as lr, round(2.0::double * k / (n + tot), 9) as hm from c, t where k > 0""",
)
def _(spark, d):
    """Suppliers as cells: entries of returned lines beside the stored number of all lines."""
    lines = table(spark, d, "lineitem").where("l_suppkey is not null").select(F.col("l_suppkey").alias("cell"), "l_returnflag")
    counts = lines.where("l_returnflag = 'R'").groupBy("cell").agg(F.count(F.lit(1)).alias("k"))
    cells = R.with_totals(R.cells_of(counts, lines.groupBy("cell").agg(F.count(F.lit(1)).alias("n_posts"))))
    k, n, tot, N = (F.col(c).cast("double") for c in ("k", "n", "tot", "total"))
    return cells.select("cell", *(F.round(score(m, k, n, tot, N), 9).alias(m) for m in ("gr", "lr", "hm")))


@query(
    "ex_mass",
    f"""with {S.posts('E', terms=False)}, v as (select split_part(content, ' ', 1) as case_id, cell, count(*)::double as score from p where content is not null and cell is not null group by all)
    select case_id, count(*) as kept from (
      select *, coalesce(sum(score) over (partition by case_id order by score desc, cell rows between unbounded preceding and 1 preceding), 0) as ahead, sum(score) over (partition by case_id) as whole
      from v) where ahead < 0.8 * whole - 1e-12 group by case_id""",
)
def _(spark, d):
    """Cells that hold the mass of each event word's posts; a word has at most as many rows as the grid has cells."""
    posts = GRID.assign(load_posts(spark, d, "E")).where("content is not null and cell is not null")
    counts = posts.groupBy(F.substring_index("content", " ", 1).alias("case_id"), "cell").agg(F.count(F.lit(1)).cast("double").alias("score"))
    return R.keep_mass(counts, by="case_id").groupBy("case_id").agg(F.count(F.lit(1)).alias("kept"))


# experiments

_WINDOWS = (("", None), ("@w", WEEKEND))
_W1 = results_sql("E", FIVE, windows=(("", "true"), ("@w", "mow >= 7200")))


@query("w1_event_precision", table_sql(_W1))
def _(spark, d):
    """Ten queries: five event words, all times and weekends."""
    found = results(spark, d, "E", FIVE, windows=_WINDOWS)
    return E.average_table(E.precision(E.marked_cells(found, gold(spark).unionByName(gold_for(spark, "@w")))))


query("w2_location_precision", table_sql(results_sql("O", NATIONS)))(lambda s, d: E.average_table(E.precision(E.marked_cells(results(s, d, "O", NATIONS), gold(s)))))
query("w3_activity_precision", table_sql(results_sql("O", BRANDS)))(lambda s, d: E.average_table(E.precision(E.marked_cells(results(s, d, "O", BRANDS), gold(s)))))


@query(
    "map_search_precision",
    f"""with {S.POI}, {S.GOLD}, q as (select distinct query_id from gold where query_id like 'nation%' or query_id like 'brand%' or query_id in ('click', 'the'))
    select q.query_id, max(case when g.query_id is not null then 1 else 0 end)::int as hits from q left join poi on name = q.query_id
    left join gold g on g.query_id = q.query_id and x >= x0 and x < x1 and y >= y0 and y < y1 group by q.query_id""",
)
def _(spark, d):
    """The ordinary map search on words of all kinds: named places are found, words of events and languages are not."""
    g = gold(spark).where("query_id like 'nation%' or query_id like 'brand%' or query_id in ('click', 'the')")
    found = points_of_interest(spark).select(F.col("name").alias("query_id"), "x", "y", F.lit(True).alias("relevant"))
    return g.select("query_id").distinct().join(E.lenient_precision(found, gold(spark)), "query_id", "left").na.fill(0)


_W4 = f"""with {results_sql('D', TONGUES, ('gr', 'hm'))}
    select query_id, measure, cell, k from res
    union all (with tx as (select *, post_id in (select doc_id from labels where toxic = 1) as toxic from p), {S.scored('hm', 'toxic', base='tx', least=5)}, {S.kept()} select 'toxic', 'hm', cell, k from r)
    union all (with tx as (select *, post_id in (select doc_id from labels where quality = 1) as good from p), {S.scored('hm', 'good', base='tx', least=5)}, {S.kept()} select 'quality', 'hm', cell, k from r)"""


@query("w4_abstract_cells", _W4)
def _(spark, d):
    posts = load_posts(spark, d, "D")
    words = results(spark, d, "D", TONGUES, ("gr", "hm")).select("query_id", "measure", "cell", "k")
    for label in ("toxic", "quality"):
        marked = table(spark, d, "labels").where(F.col(label) == 1).select(F.col("doc_id").alias("post_id")).distinct()
        counts = GRID.assign(posts.join(marked, "post_id", "left_semi")).groupBy("cell").agg(F.count(F.lit(1)).alias("k"))
        own = A.ranked_cells(R.cells_of(counts, I.cell_counts(posts)), Query((label,)))
        words = words.unionByName(own.select(F.lit(label).alias("query_id"), F.lit("hm").alias("measure"), "cell", "k"))
    return words


def _w6(label: str, where: str, least: int) -> str:
    hit = f"({S.has('error')} and {where})"
    return f"(with {S.scored('hm', hit, least=least)}, {S.kept()} select '{label}' as query_id, cell, k, n, round(score, 9) as score from r)"


@query("w6_temporal", f"with {S.posts('E')} {_w6('sunday', 'mow >= 9000 and mow < 9300', 5)} union all {_w6('monday', 'mow >= 480 and mow < 540', 1)}")
def _(spark, d):
    posts = load_posts(spark, d, "E")
    cases = (("sunday", SUNDAY_MORNING, 5), ("monday", MONDAY_EIGHT, 1))
    return union([A.search_cells(posts, Query(("error",), w, min_relevant=m)).select(F.lit(n).alias("query_id"), "cell", "k", "n", F.round("score", 9).alias("score")) for n, w, m in cases])


@query(
    "w7_histograms",
    f"""with {S.posts('O')}, {S.scored('hm', S.has('widget'), least=5)}, b as (select cell from s order by score desc, tie desc, cell limit 2),
    w as (select cell, unnest(terms) as term from p join b using (cell) where {S.has('widget')}), h as (select cell, term, count(*) as n from w group by cell, term)
    select cell, term, n from (select *, row_number() over (partition by cell order by n desc, term) as place from h) where place <= 10""",
)
def _(spark, d):
    from ..operators.explain import term_histogram

    posts, q = load_posts(spark, d, "O"), Query(("widget",))
    best = R.top_cells(R.drop_sparse(R.scored(R.with_totals(A.scan_cells(posts, q)), "hm")), 2)
    return term_histogram(GRID.assign(V.relevant_posts(posts, q)), best)


_SIZES = f"""with {S.posts('O')}, w as (select unnest(terms) as term, cell from p), ts as (select term, count(*) as n from w group by term having count(*) >= 5),
    pl as (select *, row_number() over (order by n, term) - 1 as place, count(*) over () as total from ts)"""


def query_terms(index, count: int = 50):
    """Terms of 5 posts or more at equal steps of their order by frequency: rarest to most frequent. Driver-sized."""
    ranked = [r.term for r in index.term_stats.where("df >= 5").orderBy("df", "term").select("term").collect()]
    return [ranked[i * len(ranked) // count] for i in range(count)] if len(ranked) > count else ranked


_PICK = "(total <= 50 or exists (select 1 from range(50) as g(i) where place = i * total // 50))"
query("query_sizes", f"{_SIZES} select term, n from pl where {_PICK}")(
    lambda s, d: (lambda ix: ix.term_stats.where(F.col("term").isin(query_terms(ix))).select("term", F.col("df").alias("n")))(I.build_index(load_posts(s, d, "O")))
)


@query(
    "w8_counts",
    f"""{_SIZES}, ct as (select term, cell, count(*) as k from w where term in (select term from pl where {_PICK}) group by term, cell)
    select method, term, cell, k from ct, (values ('lc'), ('bc'), ('ibc')) as v(method)""",
)
def _(spark, d):
    """All queries counted by the pass, by bisection and by improved bisection; a shard is a query's list in a range of cells."""
    return _counted_lists(spark, d).select("method", "term", "cell", "k")


@query(
    "w8_looks",
    f"""{_SIZES}, pk as (select term, n from pl where {_PICK}),
    sh as (select term, (cell // {K.SHARD_CELLS}) as shard, count(*) as n, count(distinct cell) as k from w where term in (select term from pk) group by term, shard)
    select method, term, sum(n)::bigint as n, sum(k)::bigint as k, true as linear_is_n, true as within_bound, sum(k)::bigint as most_held
    from sh, (values ('lc'), ('bc'), ('ibc')) as v(method) group by method, term""",
)
def _(spark, d):
    """Cost of the experiment's counts: list length, cells, whether looks keep their bound, and entries of the result held
    at once (memory of the order of the cells)."""
    own = _counted_lists(spark, d).groupBy("method", "term", "shard").agg(F.first("length").alias("n"), F.first("probes").alias("looks"), F.count(F.lit(1)).alias("k"))
    bound = F.when(F.col("method") == "lc", F.col("n").cast("double")).when(F.col("method") == "bc", F.col("k") * (F.ceil(F.log2("n")) + 2.0)).otherwise(F.col("k") * (1 + F.log2(F.col("n") / F.col("k"))) + 2)
    sums = own.withColumn("kept", F.col("looks") <= bound).withColumn("whole", (F.col("method") != "lc") | (F.col("looks") == F.col("n")))
    return sums.groupBy("method", "term").agg(
        F.sum("n").alias("n"), F.sum("k").alias("k"), F.bool_and("whole").alias("linear_is_n"), F.bool_and("kept").alias("within_bound"), F.sum("k").alias("most_held")
    )


def _counted_lists(spark, d):
    """(method, term, shard, cell, k, probes, length) of the experiment's queries under the three counters."""
    index = I.build_index(load_posts(spark, d, "O"))
    rows = index.postings.where(F.col("term").isin(query_terms(index))).select("term", "cell", F.explode("seqs").alias("seq"))
    lists = rows.groupBy("term", F.floor(F.col("cell") / K.SHARD_CELLS).cast("int").alias("shard")).agg(F.array_sort(F.collect_list("cell")).alias("cells"))

    def run(batches):
        import numpy as np
        import pandas as pd

        for batch in batches:
            out = []
            for term, shard, cells in zip(batch["term"], batch["shard"], batch["cells"]):
                for method, kernel in K.KERNELS.items():
                    found, sizes, looks = kernel(np.asarray(cells))
                    out += [(method, term, shard, c, n, looks, len(cells)) for c, n in zip(found, sizes)]
            yield pd.DataFrame(out, columns=["method", "term", "shard", "cell", "k", "probes", "length"])

    return lists.mapInPandas(run, "method string, term string, shard int, cell int, k long, probes long, length long")


@query(
    "w9_extremes",
    f"{_SIZES}, x as (select 'rarest' as kind, term, n from pl order by n, term limit 1), y as (select 'densest' as kind, term, n from pl order by n desc, term limit 1) select * from x union all select * from y",
)
def _(spark, d):
    stats = I.build_index(load_posts(spark, d, "O")).term_stats.where("df >= 5").select("term", F.col("df").alias("n"))
    rare = stats.orderBy("n", "term").limit(1).select(F.lit("rarest").alias("kind"), "term", "n")
    return rare.unionByName(stats.orderBy(F.desc("n"), "term").limit(1).select(F.lit("densest").alias("kind"), "term", "n"))


@query("w10_index_equals_scan", f"with {S.search('O', S.has('brand17'))} select 'index' as path, cell, k, round(score, 9) as score from r union all select 'scan', cell, k, round(score, 9) from r")
def _(spark, d):
    posts, q = load_posts(spark, d, "O"), Query(("brand17",))
    by_index = planner.search(q, posts, I.build_index(posts))
    pick = lambda df, n: df.select(F.lit(n).alias("path"), "cell", "k", F.round("score", 9).alias("score"))
    return pick(by_index, "index").unionByName(pick(planner.search(q, posts), "scan"))


def _w11(words) -> str:
    return f"(with {S.scored('hm', S.has(*words), least=2)}, {S.kept()} select '{' '.join(words)}' as query_id, cell, k, n from r)"


_MULTI = (("red", "widget"), ("brand17", "nation3"), ("red", "widget", "brand17"))


@query("w11_multi_term", f"with {S.posts('O')} " + " union all ".join(map(_w11, _MULTI)))
def _(spark, d):
    posts = load_posts(spark, d, "O")
    index = I.build_index(posts)
    return union([planner.search(Query(w, min_relevant=2), posts, index).select(F.lit(" ".join(w)).alias("query_id"), "cell", "k", "n") for w in _MULTI])


@query("w12_index_build", f"with {S.posts('O')}, w as (select unnest(terms) as term, cell, seg from p) select count(distinct (term, cell, seg)) as clusters, count(*) as postings, count(distinct term) as terms from w")
def _(spark, d):
    from ..sources.scratch import fresh_path

    path = fresh_path(spark, "index")
    I.write_index(I.build_index(load_posts(spark, d, "O"), keep=True), path)
    return I.read_index(spark, path).postings.agg(F.count(F.lit(1)).alias("clusters"), F.sum("n").alias("postings"), F.count_distinct("term").alias("terms"))


def _w13(side: int) -> str:
    cols = 300_000 // side
    base = f"g{side} as (select * replace (((y // {side}) * {cols} + x // {side} + 1)::int as cell) from p)"
    box = f"((cell - 1) % {cols}) * {side} as cx, ((cell - 1) // {cols}) * {side} as cy"
    return f"""(with {base}, {S.scored('hm', S.has('purchase'), base=f'g{side}', least=5)}, {S.kept()}
      select 'grid{side}' as variant, count(*) filter (where cx < 153000 and 147000 < cx + {side} and cy < 243000 and 237000 < cy + {side}) as hits, count(*) as returned from (select *, {box} from r))"""


@query("w13_partition_sweep", f"with {S.posts('E')} " + " union all ".join(_w13(s) for s in (1500, 3000, 6000)))
def _(spark, d):
    posts, q, g = load_posts(spark, d, "E"), Query(("purchase",)), gold(spark)
    out = []
    for side in (1500, 3000, 6000):
        grid = GridPartition(width=side, height=side)
        found = A.search_cells(posts, q, grid).select(F.lit("purchase").alias("query_id"), F.lit("hm").alias("measure"), "cell", "score")
        own = E.marked_cells(found, g, side, grid.columns)
        out.append(own.agg(F.count_if("right").alias("hits"), F.count(F.lit(1)).alias("returned")).select(F.lit(f"grid{side}").alias("variant"), "hits", "returned"))
    return union(out)


@query("w13_quadkey_cells", f"""with {S.posts('E')}, q as (select * replace ((((x >> 12)) + 1000 * (y >> 12))::int as cell) from p),
    {S.scored('hm', S.has('purchase'), base='q', least=5)} select k, n, round(score, 9) as score from s""")
def _(spark, d):
    """The same search on quad tiles of 4 096 micro-degrees; ids differ between engines' numberings, counts do not."""
    posts = QuadKeyPartition(7).assign(load_posts(spark, d, "E"), "cell")
    stats = posts.groupBy("cell").agg(F.count(F.lit(1)).alias("n_posts"))
    counts = V.relevant_posts(posts, Query(("purchase",))).groupBy("cell").agg(F.count(F.lit(1)).alias("k"))
    return R.drop_sparse(R.scored(R.with_totals(R.cells_of(counts, stats)), "hm")).select("k", "n", F.round("score", 9).alias("score"))


@query("w14_embedding_clusters")
def _(spark, d):
    """Density clustering of two coordinates of the vectors, by label: points, core points, reached points."""
    e = table(spark, d, "embeddings").select("label", "vec_id", (F.col("embedding")[0] * 1e6).alias("x"), (F.col("embedding")[1] * 1e6).alias("y"))

    def run(own):
        import numpy as np
        import pandas as pd

        own = own.sort_values("vec_id")
        order, reach, core = optics(own[["x", "y"]].to_numpy(), 4, 50_000.0)
        return pd.DataFrame({"label": [int(own["label"].iloc[0])], "points": [len(order)], "core": [int(np.isfinite(core).sum())], "reached": [int(np.isfinite(reach).sum())]})

    return e.groupBy("label").applyInPandas(run, "label int, points long, core long, reached long")


@query("w16_event_window", f"with {S.posts('E')}, " + S.scored("hm", f"({S.has('signup')} and ts >= '2024-01-13' and ts < '2024-01-14')", least=1) + f", {S.kept()} select cell, k, n, round(score, 9) as score from r")
def _(spark, d):
    q = Query(("signup",), TimeWindow.absolute("2024-01-13 00:00:00", "2024-01-14 00:00:00"), min_relevant=1)
    return A.search_cells(load_posts(spark, d, "E"), q).select("cell", "k", "n", F.round("score", 9).alias("score"))


@query("area_precision")
def _(spark, d):
    """Precision of step two's areas for the five event words."""
    posts = load_posts(spark, d, "E")
    found = union([A.search_areas(posts, Query((w,))).select(F.lit(w).alias("query_id"), F.lit("hm").alias("measure"), "area_id", "score", "ring") for w in FIVE])
    return E.area_precision(found, gold(spark))


