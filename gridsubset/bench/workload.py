"""The experiments' requests: mixed value and position ranges in six classes of result size, counted through the index in one pass and logged once."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from gridsubset.index.batch import Request, counters
from gridsubset.model.address import ranked_values
from gridsubset.model.testgrids import rows_sql
from gridsubset.store import opened
from gridsubset.tables import checkpoint_dir

N_QUERIES = 600
#: Least share of the cells (thousandths) that a request of each class aims at, and how far it varies.
AIM, VARY = (2, 30, 120, 270, 520, 780), (6, 60, 120, 220, 210, 200)
#: Grid -> variable, second variable (asked for by every third request) and SQL of its cells.
GRIDS = {
    "rows_long": ("l_extendedprice", "l_quantity", f"({rows_sql('rows_long')})"),
    "rows_mid": ("l_extendedprice", "l_quantity", f"({rows_sql('rows_mid')})"),
    "matrix": ("embedding", None, "(select vec_id * 64 + i - 1 as pos, embedding[i]::double as embedding from (select vec_id, embedding, unnest(range(1, 65)) as i from embeddings))"),
}


def requests(st, var: str, second: str | None, n_queries: int = N_QUERIES) -> list[Request]:
    """Request i: a share of the positions and a share of the values whose product is the share that its class aims at."""
    quantiles, n, out = ranked_values(st.cells, var, list(range(1001)), 1000), st.grid.size, []
    for i in range(n_queries):
        aim = AIM[i % 6] + i // 6 * 7 % VARY[i % 6]
        wide = aim + i * 37 % (1001 - aim)
        deep = min(1000, aim * 1000 // wide)
        low, start = i * 53 % (1001 - deep), i * 71 % (1001 - wide)
        ranges = [(var, quantiles[low], quantiles[low + deep])] + ([(second, 1.0 + i % 10, 50.0 - i % 7)] if second and i % 3 == 0 else [])
        out.append(Request(i, start * n // 1000, max((start + wide) * n // 1000 - 1, start * n // 1000), tuple(ranges)))
    return out


_logs: dict[tuple[str, str, str], str] = {}


def request_log(spark: SparkSession, sf: str, grid: str = "rows_mid") -> DataFrame:
    """query_id, hits, n, segments, blocks, fs of every request with hits, evaluated by the index; written on first use in an application."""
    key = (spark.sparkContext.applicationId, sf, grid)
    if key not in _logs:
        var, second, _ = GRIDS[grid]
        st = opened(spark, sf, grid)
        path = f"{checkpoint_dir(spark)}/logs/{grid}-{uuid.uuid4().hex}"
        counters(st, requests(st, var, second)).write.parquet(path)
        _logs[key] = path
    return spark.read.parquet(_logs[key])


def log_sql(grid: str, block_len: int) -> str:
    """The same rows by direct filters over all cells."""
    var, second, cells = GRIDS[grid]
    pick = lambda v: f"[{', '.join(map(str, v))}][i % 6 + 1]"
    also = f" and (i % 3 <> 0 or {second} between 1 + i % 10 and 50 - i % 7)" if second else ""
    return f"""select query_id, sum(h)::bigint as hits, any_value(n) as n, sum(s)::bigint as segments, count(*) as blocks, sum(least(h, least({block_len}, n - b * {block_len}) - h))::bigint as fs from (
      select i as query_id, n, pos // {block_len} as b, count(*) as h, count(*) filter (before is null or before < pos - 1) as s from (
        select i, n, pos, lag(pos) over (partition by i, pos // {block_len} order by pos) as before from (
          select i, n, t * n // 1000 as lo, greatest((t + w) * n // 1000 - 1, t * n // 1000) as hi, x.v as v_lo, y.v as v_hi from (
            select *, (i * 53) % (1001 - d) as l, (i * 71) % (1001 - w) as t from (select *, least(1000, p * 1000 // w) as d from (
              select *, p + (i * 37) % (1001 - p) as w from (select i, {pick(AIM)} + (i // 6 * 7) % {pick(VARY)} as p from (select unnest(range({N_QUERIES})) as i)))))
          join (select k, min({var}) filter (u * 1000 >= k * n) as v from (select {var}, sum(count(*)) over (order by {var}) as u, sum(count(*)) over () as n from {cells} group by 1), (select unnest(range(1001)) as k) group by 1) x on x.k = l
          join (select k, min({var}) filter (u * 1000 >= k * n) as v from (select {var}, sum(count(*)) over (order by {var}) as u, sum(count(*)) over () as n from {cells} group by 1), (select unnest(range(1001)) as k) group by 1) y on y.k = l + d,
          (select count(*) as n from {cells})) r
        join {cells} c on c.pos between r.lo and r.hi and c.{var} between r.v_lo and r.v_hi{also})
      group by 1, 2, 3) group by 1"""
