"""One query for each operation of the algebra, over matrices of the two worlds."""

from __future__ import annotations

from pyspark.sql import functions as F

from spgraph.functions import semiring as sr
from spgraph.operators import algebra as al
from spgraph.plans import ir
from spgraph.queries.registry import query, sql
from spgraph.sources.worlds import Messages, Purchases


def knows(spark, d) -> al.Sparse:
    return al.matrix(Purchases(spark, d).knows)


def lines(spark, d) -> al.Sparse:
    """Order lines by customer and nation of the supplier."""
    w = Purchases(spark, d)
    sold = w.lines.join(w.organisation.select(F.col("id").alias("l_suppkey"), F.col("place").alias("j")), "l_suppkey")
    return al.matrix(sold.groupBy(F.col("person").alias("i"), "j").agg(F.count("*").alias("x")))


def orders(spark, d) -> al.Sparse:
    return al.vector(Purchases(spark, d).table("orders").groupBy(F.col("o_custkey").alias("i")).agg(F.count("*").alias("x")))


def posts(spark, d) -> al.Sparse:
    return al.vector(Messages(spark, d).comment.groupBy(F.col("person").alias("i")).agg(F.count("*").alias("x")))


def of_nation(spark, d, n: int) -> al.Sparse:
    return al.vector(Purchases(spark, d).person.where(F.col("place") == n).select(F.col("id").alias("i")))


LINES = {"m": "SELECT person AS i, CAST(s_nationkey AS BIGINT) AS j, count(*) AS x FROM lines JOIN supplier ON l_suppkey = s_suppkey GROUP BY ALL"}
ORDERS = {"u": "SELECT o_custkey AS i, count(*) AS x FROM orders GROUP BY o_custkey", "p": "SELECT user_id AS i, count(*) AS x FROM events GROUP BY user_id"}
IN3 = {"n3": "SELECT id AS i FROM person WHERE place = 3", "n5": "SELECT id AS i FROM person WHERE place < 6"}


@query(sql("SELECT a.person AS i, r.j, CAST(count(*) AS BIGINT) AS x FROM reply_of r JOIN comment a ON a.id = r.i GROUP BY ALL", "reply_of"))
def op_matmul_plus_times(spark, d):
    w = Messages(spark, d)
    return ir.lower(ir.rewrite(ir.matmul(ir.transpose(ir.leaf(al.matrix(w.creator))), ir.leaf(al.matrix(w.reply_of)), sr.plus_times))).df


@query(sql("SELECT a.i, b.j, CAST(count(*) AS BIGINT) AS x FROM knows a JOIN knows b ON a.j = b.i JOIN knows m ON m.i = a.i AND m.j = b.j GROUP BY a.i, b.j", "knows"))
def op_matmul_masked(spark, d):
    k = knows(spark, d)
    return al.matmul(k, k, sr.plus_pair, mask=k).df


@query(sql("SELECT DISTINCT a.i, b.j FROM knows a JOIN knows b ON a.j = b.i WHERE NOT EXISTS (SELECT 1 FROM knows m WHERE m.i = a.i AND m.j = b.j)", "knows"))
def op_matmul_complement(spark, d):
    k = knows(spark, d)
    return al.matmul(k, k, sr.any_pair, mask=k, complement=True).df


@query(sql("SELECT j AS i, CAST(count(*) AS BIGINT) AS x FROM knows WHERE i IN (SELECT i FROM n3) GROUP BY j", "knows", "person", more=IN3))
def op_vecmat(spark, d):
    return al.vecmat(of_nation(spark, d, 3), knows(spark, d), sr.plus_pair).df


@query(sql("SELECT m.i, CAST(sum(m.x * v.x) AS BIGINT) AS x FROM m JOIN (SELECT n_nationkey AS i, n_regionkey + 1 AS x FROM nation) v ON m.j = v.i GROUP BY m.i", "lines", more=LINES))
def op_matvec(spark, d):
    v = Purchases(spark, d).table("nation").select(F.col("n_nationkey").cast("long").alias("i"), (F.col("n_regionkey") + 1).cast("long").alias("x"))
    return al.matvec(lines(spark, d), al.vector(v), sr.plus_times).df


@query(sql("SELECT m.i, CAST(min(m.x + v.x) AS BIGINT) AS x FROM m JOIN (SELECT n_nationkey AS i, n_regionkey + 1 AS x FROM nation) v ON m.j = v.i GROUP BY m.i", "lines", more=LINES))
def op_matvec_min_plus(spark, d):
    v = Purchases(spark, d).table("nation").select(F.col("n_nationkey").cast("long").alias("i"), (F.col("n_regionkey") + 1).cast("long").alias("x"))
    return al.matvec(lines(spark, d), al.vector(v), sr.min_plus).df


@query(sql("SELECT coalesce(u.i, p.i) AS i, coalesce(u.x, 0) + coalesce(p.x, 0) AS x FROM u FULL JOIN p ON u.i = p.i", more=ORDERS))
def op_union(spark, d):
    return al.union(orders(spark, d), posts(spark, d), "plus").df


@query(sql("SELECT coalesce(u.i, p.i) AS i, CASE WHEN u.i IS NULL THEN p.x WHEN p.i IS NULL THEN u.x ELSE u.x - p.x END AS x FROM u FULL JOIN p ON u.i = p.i", more=ORDERS))
def op_union_minus(spark, d):
    return al.union(orders(spark, d), posts(spark, d), "minus").df


@query(sql("SELECT u.i, u.x * p.x AS x FROM u JOIN p ON u.i = p.i", more=ORDERS))
def op_intersect(spark, d):
    return al.intersect(orders(spark, d), posts(spark, d), "times").df


@query(sql("SELECT i, j FROM knows WHERE i IN (SELECT i FROM n3) AND j IN (SELECT i FROM n5)", "knows", "person", more=IN3))
def op_submatrix(spark, d):
    w = Purchases(spark, d)
    return al.submatrix(knows(spark, d), of_nation(spark, d, 3), al.vector(w.person.where("place < 6").select(F.col("id").alias("i")))).df


@query(sql("SELECT ri.r AS i, rj.r AS j FROM knows k JOIN d1 ri ON k.i = ri.i JOIN d2 rj ON k.j = rj.i", "knows", "person", more=IN3 | {"d1": "SELECT i, row_number() OVER (ORDER BY i) - 1 AS r FROM n3", "d2": "SELECT i, row_number() OVER (ORDER BY i) - 1 AS r FROM n5"}))
def op_submatrix_relabelled(spark, d):
    w = Purchases(spark, d)
    return al.submatrix(knows(spark, d), of_nation(spark, d, 3), al.vector(w.person.where("place < 6").select(F.col("id").alias("i"))), relabel=True).df


@query(sql("SELECT j AS i, x FROM m WHERE i = 7", "lines", more=LINES))
def op_row(spark, d):
    return al.row(lines(spark, d), 7).df


@query(sql("SELECT i, x FROM m WHERE j = 3", "lines", more=LINES))
def op_column(spark, d):
    return al.column(lines(spark, d), 3).df


@query(sql("SELECT i, x FROM u WHERE i IN (SELECT i FROM n3)", "person", more=ORDERS | IN3))
def op_subvector(spark, d):
    return al.subvector(orders(spark, d), of_nation(spark, d, 3)).df


@query(sql("SELECT 7 AS i, 3 AS j, (SELECT x FROM m WHERE i = 7 AND j = 3) AS x", "lines", more=LINES))
def op_element(spark, d):
    return spark.createDataFrame([(7, 3, al.element(lines(spark, d), 7, 3))], "i int, j int, x long")


@query(sql("SELECT i, j, CAST(bit_count(x) AS BIGINT) AS x FROM m", "lines", more=LINES))
def op_apply(spark, d):
    return al.apply(lines(spark, d), "popcount").df


@query(sql("SELECT i, j, x * 10 AS x FROM m", "lines", more=LINES))
def op_apply_times(spark, d):
    return al.apply(lines(spark, d), "times", 10).df


@query(sql("SELECT * FROM m WHERE x > 2", "lines", more=LINES))
def op_select_gt(spark, d):
    return al.select(lines(spark, d), "gt", 2).df


@query(sql("SELECT * FROM m WHERE x >= 2", "lines", more=LINES))
def op_select_ge(spark, d):
    return al.select(lines(spark, d), "ge", 2).df


@query(sql("SELECT i, j, x - 1 AS x FROM m WHERE x - 1 <> 0", "lines", more=LINES))
def op_select_nonzero(spark, d):
    return al.select(al.apply(lines(spark, d), "minus", 1), "nonzero").df


@query(sql("SELECT i, j FROM knows WHERE i < j", "knows"))
def op_select_upper(spark, d):
    return al.select(knows(spark, d), "upper").df


@query(sql("SELECT i, CAST(sum(x) AS BIGINT) AS x FROM m GROUP BY i", "lines", more=LINES))
def op_reduce_rows(spark, d):
    return al.reduce_rows(lines(spark, d), "plus").df


@query(sql("SELECT j AS i, max(x) AS x FROM m GROUP BY j", "lines", more=LINES))
def op_reduce_cols(spark, d):
    return al.reduce_cols(lines(spark, d), "max").df


@query(sql("SELECT CAST(sum(x) AS BIGINT) AS x FROM m", "lines", more=LINES))
def op_reduce_all(spark, d):
    return al.reduce_all(lines(spark, d), "plus")


@query(sql("SELECT j AS i, i AS j, x FROM m", "lines", more=LINES))
def op_transpose(spark, d):
    return al.transpose(lines(spark, d)).df


@query(sql("SELECT l_partkey AS i, l_suppkey AS j, CAST(max(l_quantity) AS BIGINT) AS x FROM lineitem GROUP BY ALL"))
def op_build_dup(spark, d):
    rows = Purchases(spark, d).table("lineitem").select(F.col("l_partkey").alias("i"), F.col("l_suppkey").alias("j"), F.col("l_quantity").cast("long").alias("x"))
    return al.build_matrix(rows, "max").df


@query(sql("SELECT i, j, true AS x FROM knows", "knows"))
def op_tuples(spark, d):
    return al.tuples(knows(spark, d))


@query(sql("SELECT i, i AS j FROM n3", "person", more=IN3))
def op_diagonal(spark, d):
    return al.diagonal(of_nation(spark, d, 3)).df


@query(sql("SELECT u.i, u.x + coalesce(p.x, 0) AS x FROM u LEFT JOIN p ON u.i = p.i AND u.i IN (SELECT i FROM n3) UNION ALL SELECT p.i, p.x FROM p WHERE p.i IN (SELECT i FROM n3) AND p.i NOT IN (SELECT i FROM u)", "person", more=ORDERS | IN3))
def op_write_accum(spark, d):
    return al.write(orders(spark, d), posts(spark, d), mask=of_nation(spark, d, 3), accum="plus").df


@query(sql("SELECT p.i, p.x FROM p WHERE p.i NOT IN (SELECT i FROM n3)", "person", more=ORDERS | IN3))
def op_write_complement_replace(spark, d):
    return al.write(orders(spark, d), posts(spark, d), mask=of_nation(spark, d, 3), complement=True, replace_=True).df


@query(sql("SELECT i, CASE WHEN i IN (SELECT i FROM n3) THEN 1 ELSE x END AS x FROM u UNION ALL SELECT i, 1 FROM n3 WHERE i NOT IN (SELECT i FROM u)", "person", more=ORDERS | IN3))
def op_assign_scalar(spark, d):
    return al.assign_scalar(orders(spark, d), of_nation(spark, d, 3), 1).df


@query(sql("SELECT u.i, round(CASE WHEN p.x - 1 = 0 THEN 0 ELSE u.x / (p.x - 1) END, 9) AS x FROM u JOIN p ON u.i = p.i", more=ORDERS))
def op_safe_div(spark, d):
    out = al.intersect(orders(spark, d), al.apply(posts(spark, d), "minus", 1), "safe_div")
    return out.df.select("i", F.round("x", 9).alias("x"))


WEDGES = sql("SELECT a.i, b.j, CAST(count(*) AS BIGINT) AS x FROM knows a JOIN knows b ON a.j = b.i JOIN n3 ON a.i = n3.i JOIN n5 ON b.j = n5.i JOIN knows m ON m.i = a.i AND m.j = b.j GROUP BY a.i, b.j", "knows", "person", more=IN3)


@query(WEDGES)
def plan_masked_product(spark, d):
    w = Purchases(spark, d)
    k = ir.leaf(al.matrix(w.knows))
    some = al.vector(w.person.where("place < 6").select(F.col("id").alias("i")))
    wedges = ir.matmul(ir.matmul(ir.matmul(ir.diag(of_nation(spark, d, 3)), k, sr.any_pair), ir.matmul(k, ir.diag(some), sr.any_pair), sr.plus_pair), ir.diag(some), sr.plus_pair)
    return ir.lower(ir.rewrite(ir.mask(wedges.kids[0], k))).df


@query(sql("SELECT i, j FROM knows WHERE i IN (SELECT i FROM n5) AND j IN (SELECT i FROM n5)", "knows", "person", more=IN3))
def plan_diag_product(spark, d):
    w = Purchases(spark, d)
    some = ir.diag(al.vector(w.person.where("place < 6").select(F.col("id").alias("i"))))
    return ir.lower(ir.rewrite(ir.matmul(ir.matmul(some, ir.leaf(al.matrix(w.knows)), sr.lor_land), some, sr.lor_land))).df.select("i", "j")
