"""Oracle SQL for DuckDB, put together from the arrays' definitions."""

from __future__ import annotations

SALES = "lineitem join orders on l_orderkey=o_orderkey join customer on o_custkey=c_custkey"
ARRAYS = {
    "qty": "select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem group by 1,2",
    "a": "select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem where l_returnflag='A' group by 1,2",
    "b": "select l_partkey i, l_suppkey j, sum(l_quantity) v from lineitem where l_linestatus='F' group by 1,2",
    "rate": "select o_custkey i, l_partkey j, cast(1 + cast(sum(l_quantity) as bigint) % 5 as double) v from lineitem join orders on l_orderkey=o_orderkey group by 1,2",
    "nn": f"select cast(c_nationkey as bigint) i, cast(s_nationkey as bigint) j, sum(l_quantity) v from {SALES} join supplier on l_suppkey=s_suppkey group by 1,2",
    "eu": "select user_id i, cast(extract(day from ts) - 1 as bigint) j, cast(count(*) as double) v from events group by 1,2",
    "mp": "select cast((extract(year from l_shipdate)-1995)*12 + extract(month from l_shipdate)-1 as bigint) i, l_partkey j, sum(l_quantity) v from lineitem group by 1,2",
    "t3": f"select cast(c_nationkey as bigint) i, cast(b.bi as bigint) j, cast((extract(year from l_shipdate)-1995)*12 + extract(month from l_shipdate)-1 as bigint) k, sum(l_quantity) v from {SALES} join part on l_partkey=p_partkey join (select p_brand pb, row_number() over (order by p_brand)-1 bi from (select distinct p_brand from part) d) b on b.pb=p_brand group by 1,2,3",
    "emb": "select vec_id i, cast(g.k as bigint) j, cast(embedding[g.k+1] as double) v from embeddings, (select unnest(range(64)) k) g",
    "dense": "select c_custkey i, cast(k.j as bigint) j, ((7919*c_custkey + 104729*k.j + c_nationkey) % 101)/10 v from customer cross join (select unnest(range(16)) j) k",
    "p0": "select c_custkey i, r, cast((31*c_custkey+17*r) % 97 as double)/97 v from customer cross join (select unnest(range(8)) r) k",
    "q0": "select p_partkey j, r, cast((13*p_partkey+29*r) % 97 as double)/97 v from part cross join (select unnest(range(8)) r) k",
}


def with_(names: str, body: str) -> str:
    return "with " + ", ".join(f"{n} as ({ARRAYS[n]})" for n in names.split()) + " " + body


GRAM = with_("qty", "select x.j i, y.j j, sum(x.v*y.v) v from qty x join qty y on x.i=y.i group by 1,2")
RESIDUAL = "with " + ", ".join(f"{n} as ({ARRAYS[n]})" for n in ("rate", "p0", "q0")) + ", pq as (select p0.i, q0.j, sum(p0.v*q0.v) v from p0 join q0 on p0.r=q0.r group by 1,2), e as (select pq.i, pq.j, coalesce(rate.v,0)-pq.v v from pq left join rate on rate.i=pq.i and rate.j=pq.j)"
NEW_P = RESIDUAL + ", eq as (select e.i, q0.r, sum(e.v*q0.v) v from e join q0 on e.j=q0.j group by 1,2), pn as (select p0.i, p0.r, p0.v + 0.002*(2*eq.v - 0.02*p0.v) v from p0 join eq on p0.i=eq.i and p0.r=eq.r)"
SMOOTH = "select t.i i, u.j j, round({f},4) v from (select cast(n_nationkey as bigint) i from nation) t cross join (select cast(n_nationkey as bigint) j from nation) u join nn n on n.i between t.i-1 and t.i+1 and n.j between u.j-1 and u.j+1 group by 1,2"
SHIFTED = "with " + f"nn as ({ARRAYS['nn']}), g as (select cast(x.i as bigint) i, cast(y.j as bigint) j, coalesce(nn.v, 0) v from (select unnest(range(25)) i) x cross join (select unnest(range(25)) j) y left join nn on nn.i=x.i and nn.j=y.j), s as (select greatest(max(v), 0) * 25 s from g), m as (select i, j, v + case when i=j then s else 0 end v from g, s) "
ADD = with_("a b", "select coalesce(a.i,b.i) i, coalesce(a.j,b.j) j, coalesce(a.v,0)+coalesce(b.v,0) v from a full outer join b on a.i=b.i and a.j=b.j")
ROW_SUMS = with_("qty", "select i, sum(v) v from qty group by 1")

METHODS: dict[str, str] = {
    **dict.fromkeys(("row_sums_tiled", "row_sums_coord", "row_sums_lists"), ROW_SUMS),
    "col_sums_tiled": with_("qty", "select j i, sum(v) v from qty group by 1"),
    "row_max_tiled": with_("qty", "select i, max(v) v from qty group by 1"),
    "row_mean_tiled": with_("qty", "select i, round(avg(v),6) v from qty group by 1"),
    **dict.fromkeys(("add_tiled_native", "add_tiled_numpy", "add_coord", "add_unfused"), ADD),
    "subtract_tiled": ADD.replace("+coalesce(b.v", "-coalesce(b.v"),
    "hadamard_tiled": with_("a b", "select a.i, a.j, a.v*b.v v from a join b on a.i=b.i and a.j=b.j"),
    "map_cells": with_("qty", "select i, j, v*2+1 v from qty"),
    "transpose_filter_inc": with_("qty", "select j i, i j, v+1 v from qty where v>10"),
    **dict.fromkeys(("matmul_coord", "matmul_join_reduce", "matmul_gbj", "matmul_gbj_grid", "matmul_gbj_3d", "matmul_broadcast", "matmul_gbj_coord", "matmul_group_list", "matmul_blockmatrix", "matmul_rdd", "matmul_rdd_cogroup", "sparse_tile_matmul"), GRAM),
    "matmul_rate_qty": with_("rate qty", "select r.i i, q.j j, sum(r.v*q.v) v from rate r join qty q on r.j=q.i group by 1,2"),
    "gram_embeddings": with_("emb", "select x.j i, y.j j, round(sum(x.v*y.v),6) + 0.0 v from emb x join emb y on x.i=y.i group by 1,2"),
    "matvec": with_("qty", "select q.i, sum(q.v*(s.s_suppkey+1)) v from qty q join supplier s on q.j=s.s_suppkey group by 1"),
    "vecmat": with_("qty", "select q.j i, sum(q.v*(p.p_partkey+1)) v from qty q join part p on q.i=p.p_partkey group by 1"),
    **dict.fromkeys(("semiring_min_plus", "semiring_min_plus_grid"), with_("nn", "select a.i i, b.j j, min(a.v+b.v) v from nn a join nn b on a.j=b.i group by 1,2")),
    "dot_product": "select round(sum(p_retailprice * q),2) v from part join (select l_partkey, sum(l_quantity) q from lineitem group by 1) z on p_partkey=l_partkey",
    "outer_product": "with u as (select cast(n_nationkey as bigint) i, cast(n_nationkey+1 as double) v from nation) select a.i, b.i j, a.v*b.v v from u a cross join u b",
    "rotate_rows": with_("eu", "select (i+1) % (select max(user_id)+1 from events) i, j, v from eu"),
    "rotate_rows_months": with_("mp", "select (i+1) % (select max(i)+1 from mp) i, j, v from mp"),
    "rotate_cols": with_("eu", "select i, (j+1) % 31 j, v from eu"),
    "shift_rows": with_("eu", "select i+1 i, j, v from eu where i+1 < (select max(user_id)+1 from events)"),
    "slice_matrix": with_("qty", "select i-100 i, j-10 j, v from qty where i>=100 and i<1100 and j>=10 and j<60"),
    "concat_rows": with_("a b", "select i, j, v from a union all select i + (select max(p_partkey)+1 from part), j, v from b"),
    "concat_cols": with_("a b", "select i, j, v from a union all select i, j + (select max(s_suppkey)+1 from supplier), v from b"),
    "reverse_rows": with_("eu", "select (select max(user_id) from events) - i i, j, v from eu"),
    "diagonal": with_("nn", "select i, v from nn where i=j"),
    "trace": with_("nn", "select sum(case when i=j then v else 0 end) v from nn"),
    "frobenius": with_("nn", "select round(sqrt(sum(v*v)),6) v from nn"),
    "smooth_count": with_("nn", SMOOTH.format(f="avg(n.v)")),
    "smooth_coord": with_("nn", SMOOTH.format(f="avg(n.v)")),
    "smooth_comprehension": with_("nn", SMOOTH.format(f="avg(n.v)")),
    "histogram_tiles": with_("qty", "select cast(floor(v/10) as bigint) i, cast(count(*) as double) v from qty group by 1"),
    "coarsen_tiles": with_("qty", "select i//10 i, j//10 j, sum(v) v from qty group by 1,2"),
    "gbj_mean": with_("qty", "select x.j i, y.j j, round(avg(x.v*y.v),6) v from qty x join qty y on x.i=y.i group by 1,2"),
    "gbj_conditions": with_("qty", "select x.j i, y.j j, sum(x.v*y.v) v from qty x join qty y on x.i=y.i where x.v > 20 and y.j % 2 = 0 group by 1,2"),
    "row_sums_native": with_("qty", "select n.i, round(coalesce(sum(v),0),6) v from (select unnest(range((select max(p_partkey)+1 from part))) i) n left join qty on qty.i=n.i group by 1"),
    "col_max_native": with_("qty", "select n.i, round(case when count(v) < (select max(p_partkey)+1 from part) then greatest(coalesce(max(v),0),0) else max(v) end,6) v from (select unnest(range((select max(s_suppkey)+1 from supplier))) i) n left join qty on qty.j=n.i group by 1"),
    "smooth_zero9": with_("nn", SMOOTH.format(f="sum(n.v)/9")),
    "sorted_vector_true": "select count(*) = 0 as ok from (select ts, lead(ts) over (order by event_id) nx from events) z where nx < ts",
    "sorted_vector_false": "select count(*) = 0 as ok from (select o_orderdate d, lead(o_orderdate) over (order by o_orderkey) nx from orders) z where nx < d",
    "department_count": "select n_name, count(*) as cnt from customer join nation on c_nationkey=n_nationkey group by n_name",
    "department_count_suppliers": "select n_name, count(*) as cnt from supplier join nation on s_nationkey=n_nationkey group by n_name",
    "group_elim_map": with_("qty", "select i, j, v+1 v from qty"),
    "nested_group_by": with_("qty", "select c i, cast(count(*) as bigint) cnt from (select i, count(*) c from qty group by 1) z group by 1"),
    "tensor_mode_sum": with_("t3", "select i, j, sum(v) v from t3 group by 1,2"),
    "tensor_contract": with_("t3", "select i, j, sum(v*(k+1)) v from t3 group by 1,2"),
    "tensor_slice": with_("t3", "select i, j, v from t3 where k=10"),
    "factorize_error": RESIDUAL + " select round(sqrt(sum(v*v)),4) fro, round(max(abs(v)),6) mx from e",
    "factorize_P": NEW_P + " select i, cast(r as bigint) r, round(v, 6) v from pn",
    "factorize_Q": NEW_P + ", ep as (select e.j, pn.r, sum(e.v*pn.v) v from e join pn on e.i=pn.i group by 1,2) select q0.j, cast(q0.r as bigint) r, round(q0.v + 0.002*(2*ep.v - 0.02*q0.v), 4) v from q0 join ep on q0.j=ep.j and q0.r=ep.r",
    **dict.fromkeys(("lu_product", "lu_pivoted_product"), SHIFTED + "select i, j, round(v, 3) + 0.0 v from m"),
    "inverse_product": "select cast(i as bigint) i, cast(j as bigint) j, case when i=j then 1.0::double else 0.0::double end v from (select unnest(range(25)) i) x cross join (select unnest(range(25)) j) y",
    "matmul_chain": with_("qty", "select g.i, z.i j, sum(g.v*z.v) v from (select x.j i, y.j l, sum(x.v*y.v) v from qty x join qty y on x.i=y.i group by 1,2) g join qty z on g.l=z.j group by 1,2"),
    "reshape_matrix": with_("eu", "select (i*31+j) // n.n i, (i*31+j) % n.n j, v from eu, (select max(user_id)+1 n from events) n"),
    "gather_rows": with_("eu", "select (i-1)//3 i, j, v from eu where i>=1 and (i-1) % 3 = 0"),
    "set_diagonal": with_("nn", "select i, j, v from nn where i<>j union all select k, k, cast(k+1 as double) from (select cast(unnest(range(25)) as bigint) k) z"),
    "identity_product": with_("nn", "select i, j, v from nn"),
    "add_blockmatrix": f"select * from ({ADD}) z where v <> 0",
    "subtract_blockmatrix": "select * from (" + ADD.replace("+coalesce(b.v", "-coalesce(b.v") + ") z where v <> 0",
    "transpose_blockmatrix": with_("a", "select j i, i j, v from a"),
    **dict.fromkeys(("tiled_roundtrip", "retile_roundtrip", "packed_roundtrip", "sparse_roundtrip", "array_store_roundtrip", "triples_text", "table_to_matrix"), with_("qty", "select i, j, v from qty")),
    "storage_footprint": with_("qty", "select cast(count(*) as bigint) cells, cast(count(*)*24 as bigint) pair_bytes, cast(count(distinct (i//64)*100000 + j//64) as bigint) tiles, cast(count(distinct (i//64)*100000 + j//64)*8*64*64 as bigint) tile_bytes from qty"),
    "gbj_replication_count": with_("qty", "select cast(count(distinct (i//64)*100000 + j//64) * ((select max(s_suppkey) from supplier)//64 + 1) as bigint) left_copies, cast(count(distinct (i//64)*100000 + j//64) * ((select max(s_suppkey) from supplier)//64 + 1) as bigint) right_copies from qty"),
    "routing_targets": "with n as (select max(user_id)+1 n from events), x as (select distinct i//16 t, ((i+1) % n.n)//16 u from n, (select distinct user_id i from events) z) select cast(t as bigint) t, cast(count(*) as bigint) targets from x group by 1",
    "synthetic_add": with_("dense", "select i, j, v + v v from dense"),
    "synthetic_matmul": with_("dense", "select a.j i, b.j j, round(sum(a.v*b.v),4) v from dense a join dense b on a.i=b.i group by 1,2"),
}
