"""A planted corpus with known truth: one page per customer, one provider per nation.

Integer arithmetic on keys only. Parking providers carry pages of five
templates with small differences, mixed ones some of them, one runs a shared
frame, all other pages grow from the customer's order history.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from tagkin.sources.tables import table

#: The pieces that pages are put together from.
LINK = "<li><a>x</a></li>"
FORM = "<form><input><input></form>"
TABLE = "<table><tr><td>x</td><td>x</td></tr></table>"
AD_EVEN = "<div><a>x</a><span>x</span></div>"
AD_ODD = "<dl><dt>x</dt><dd>x</dd></dl>"
HEAD, TAIL = "<html><head><title>x</title></head><body>", "</body></html>"
ERROR = "<html><body><h1>x</h1></body></html>"
BLOCKS = {"1": "<p>x</p>", "2": "<h2>x</h2><p>x</p><p>x</p>", "3": f"<ul>{LINK}{LINK}</ul>", "4": TABLE, "5": "<section><img><span>x</span></section>"}
FRAME = ("<html><head><title>x</title><meta><link></head><body><header><nav><ul>" + LINK * 8 + "</ul></nav></header><main>", "</main><aside><h3>x</h3><ul>" + "<li>x</li>" * 3 + "</ul></aside><footer><p>x</p></footer></body></html>")


def page_sql(joined: str, refresh: bool = False) -> str:
    """SQL over customer and orders for page_id, provider, kind, truth, near_empty, html.

    ``joined`` aggregates the blocks of a customer in order of (date, key);
    it is the only place where dialects differ.
    """
    block = "case substr(o_orderpriority, 1, 1) " + " ".join(f"when '{k}' then '{v}'" for k, v in BLOCKS.items()) + " else '' end"
    meta = "case when kind = 'parking' and s.c % 4 = 0 then concat('<meta http-equiv=\"refresh\" content=\"0; url=http://park', cast(p as varchar(9)), '.example.net/\">') else '' end" if refresh else "''"
    return f"""
    with k as (select c_custkey c, c_nationkey p, c_nationkey % 5 = 0 parking,
                      case when c_nationkey % 5 = 0 then 'parking' when c_nationkey % 7 = 3 then 'mixed' when c_nationkey = 1 then 'cms' else 'host' end kind,
                      case c_mktsegment when 'AUTOMOBILE' then 0 when 'BUILDING' then 1 when 'FURNITURE' then 2 when 'HOUSEHOLD' then 3 else 4 end t
               from customer),
    b as (select o_custkey c, {joined.format(block=f"repeat({block}, cast(1 + cast(floor(o_totalprice / 1000) as bigint) % 4 as int))")} body from orders group by o_custkey),
    s as (select *, kind = 'parking' or (kind = 'mixed' and c % 10 < 3) spam from k)
    select s.c page_id, cast(p as varchar(9)) provider, kind, case when spam then 'spam' else 'regular' end truth, not spam and s.c % 50 = 49 near_empty,
           case when spam then concat('<html><head><title>x</title>', {meta}, '</head><body><div><ul>', repeat('{LINK}', 4 + t), '</ul></div>',
                                      case s.c % 3 when 0 then '{FORM}' when 1 then '{TABLE}' else '' end,
                                      repeat(case when t % 2 = 0 then '{AD_EVEN}' else '{AD_ODD}' end, 6 + 2 * t), '{TAIL}')
                when s.c % 50 = 49 then '{ERROR}'
                when kind = 'cms' then concat('{FRAME[0]}', coalesce(body, ''), '{FRAME[1]}')
                else concat('{HEAD}', coalesce(body, ''), '{TAIL}') end html
    from s left join b on s.c = b.c
    """


#: Orders are gathered by what their block follows from, not as text; of the price that is the thousands modulo 4.
SPARK_JOINED = "array_join(transform(array_sort(collect_list(struct(o_orderdate, o_orderkey, substr(o_orderpriority, 1, 1) as p, cast(floor(o_totalprice / 1000) as bigint) % 4 * 1000 as v))), x -> [{block}]), '')"
DUCK_JOINED = "string_agg({block}, '' order by o_orderdate, o_orderkey)"


def pages(spark: SparkSession, root: str, refresh: bool = False) -> DataFrame:
    """page_id, provider, kind, truth, near_empty, html."""
    names = {n: f"__planted_{n}" for n in ("customer", "orders")}
    sql = page_sql(SPARK_JOINED, refresh)
    start, block, end = re.split(r"[\[\]]", sql)
    sql = start + block.replace("o_orderpriority", "x.p").replace("o_totalprice", "x.v") + end
    sql = sql.replace("from customer)", "from {customer})").replace("from orders ", "from {orders} ")
    for a, b in (("{customer}", names["customer"]), ("{orders}", names["orders"])):
        sql = sql.replace(a, b)
    table(spark, root, "customer").select("c_custkey", "c_nationkey", "c_mktsegment").createOrReplaceTempView(names["customer"])
    table(spark, root, "orders").select("o_orderkey", "o_custkey", "o_totalprice", "o_orderdate", "o_orderpriority").createOrReplaceTempView(names["orders"])
    return spark.sql(sql)
