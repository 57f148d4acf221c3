"""SQL surface: the index as views, and the estimators as SQL text with named parameters."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..plans.index import Indexed

BOX = "x_lo < :x_hi and x_hi >= :x_lo and y_lo < :y_hi and y_hi >= :y_lo and t_lo < :t_hi and t_hi >= :t_lo"
#: ranks in two levels: inside a block of leaves, and the blocks before (a window over as many rows as there are blocks)
RANKS = """{name}_sizes as (select {by}leaf_no div 65536 as block, count(*) as m from {name}_leaves group by {by}leaf_no div 65536),
{name}_before as (select {by}block, coalesce(sum(m) over ({part}order by block rows between unbounded preceding and 1 preceding), 0) as before from {name}_sizes),
{name} as (select l.*, before + row_number() over (partition by {by}l.leaf_no div 65536 order by leaf_no) - 1 as rank from {name}_leaves l join {name}_before b on {on}l.leaf_no div 65536 = b.block)"""
COVER = f"cover_leaves as (select leaf_no from leaf_catalog where {BOX}),\n" + RANKS.format(name="cover", by="", part="", on="")
VALUES = """k as (select traj_id, count(*) as k from leaf_members join cover using (leaf_no) group by traj_id),
f as (select leaf_no, sum(1 / k) as f, sum(length / k) as h from leaf_members join cover using (leaf_no) join k using (traj_id) join attrs using (traj_id) group by leaf_no)"""
DRAWS = """n as (select count(*) as n from cover),
draws as (select cast(conv(substr(md5(concat_ws(':', :seed, t)), 1, 15), 16, 10) as bigint) % n as rank from n, lateral (select explode(sequence(1, :budget)) as t)),
drawn as (select leaf_no from draws join cover using (rank))"""
#: a set of queries comes as the view ``query_set``: qid and the box; :ratio in thousandths
SHARED = (
    """covered as (select qid, leaf_no from leaf_catalog c join query_set q on c.x_lo < q.x_hi and c.x_hi >= q.x_lo and c.y_lo < q.y_hi and c.y_hi >= q.y_lo and c.t_lo < q.t_hi and c.t_hi >= q.t_lo),
need as (select qid, count(*) as n, greatest(1, (count(*) * :ratio + 500) div 1000) as budget from covered group by qid),
k as (select qid, traj_id, count(*) as k from leaf_members join covered using (leaf_no) group by qid, traj_id),
f as (select qid, leaf_no, sum(1 / k) as f, sum(length / k) as h from leaf_members join covered using (leaf_no) join k using (qid, traj_id) join attrs using (traj_id) group by qid, leaf_no),
signed_leaves as (select leaf_no, array_join(transform(array_sort(collect_set(qid)), q -> cast(q as string)), ',') as sig from covered group by leaf_no),
"""
    + RANKS.format(name="signed", by="sig, ", part="partition by sig ", on="l.sig = b.sig and ").replace("partition by sig, l.", "partition by l.sig, l.")
    + """,
strata as (select sig, count(*) as m from signed group by sig),
shares as (select sig, m, qid, (budget * m + n - 1) div n as share from (select sig, m, explode(split(sig, ',')) as part from strata) join need on qid = cast(part as int)),
most as (select sig, m, max(share) as drawn from shares group by sig, m),
draws as (select sig, t, cast(conv(substr(md5(concat_ws(':', :seed, sig, t)), 1, 15), 16, 10) as bigint) % m as rank from most, lateral (select explode(sequence(1, drawn)) as t)),
drawn as (select sig, t, leaf_no from draws join signed using (sig, rank))"""
)

TEXTS = {
    "exact": f"with {COVER} select count(distinct traj_id) as n_traj from leaf_members join cover using (leaf_no)",
    "identity": f"with {COVER}, {VALUES} select sum(f) as n_traj, sum(h) as total from f",
    "estimate": f"with {COVER}, {VALUES}, {DRAWS} select any_value(n) / :budget * sum(coalesce(f, 0)) as n_traj, any_value(n) / :budget * sum(coalesce(h, 0)) as total, sum(h) / nullif(sum(f), 0) as mean "
    "from drawn left join f using (leaf_no) cross join n",
    "shared": f"with {SHARED} select qid, count(*) as draws_used, sum(m / share * coalesce(f, 0)) as n_traj, sum(m / share * coalesce(h, 0)) as total from drawn join shares using (sig) left join f using (qid, leaf_no) "
    "where t <= share group by qid",
}


def register_views(indexed: Indexed, attrs: DataFrame, queries: DataFrame | None = None) -> None:
    """``leaf_catalog``, ``leaf_members``, ``postings``, ``attrs``, and ``query_set`` where queries are given."""
    indexed.catalog.createOrReplaceTempView("leaf_catalog")
    indexed.members.createOrReplaceTempView("leaf_members")
    indexed.members.select("traj_id", "leaf_no").createOrReplaceTempView("postings")
    attrs.createOrReplaceTempView("attrs")
    if queries is not None:
        queries.createOrReplaceTempView("query_set")


def answer_sql(spark: SparkSession, text: str, **args) -> DataFrame:
    """A named text of ``TEXTS`` or any SQL over the views, with named parameters."""
    return spark.sql(TEXTS.get(text, text), args=args)
