"""The registered queries of the training-data operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import ann, bbpe, binout, langid, mixing, pii, simhash, topk, toxicity, wordpiece
from .common import read

Query = Callable[[SparkSession, str], DataFrame]

QUERIES: dict[str, Query] = {
    "op1_pii": lambda spark, d: pii.extract(read(spark, d, "documents")),
    "op2_hilbert_ann": lambda spark, d: ann.nearest(read(spark, d, "embeddings")),
    "op4_topk": lambda spark, d: topk.top(read(spark, d, "embeddings")),
    "op7_mixing": lambda spark, d: mixing.mix(read(spark, d, "documents")),
    "op9_toxicity": lambda spark, d: toxicity.classify(read(spark, d, "documents"), read(spark, d, "labels")),
    "op5_token_counts": lambda spark, d: wordpiece.token_counts(read(spark, d, "documents")),
    "op8_langid": lambda spark, d: langid.identify(read(spark, d, "documents")),
    "op6_bbpe": lambda spark, d: bbpe.round_trip(read(spark, d, "documents")),
    "op10_binout": lambda spark, d: binout.round_trip(read(spark, d, "documents")),
    "op3_simhash": lambda spark, d: simhash.near_duplicates(read(spark, d, "documents")),
}

def _topk_sql() -> str:
    """Exact by definition: every query against every row."""
    return f"""
    with v as (select vec_id, [cast(floor(cast(x as double) * {topk.SCALE}) as bigint) for x in embedding] as c from embeddings),
    pairs as (select q.vec_id as query_id, v.vec_id, cast(list_sum([z[1] * z[2] for z in list_zip(q.c, v.c)]) as bigint) as score from v q, v where q.vec_id % {topk.QUERY_EVERY} = 0 and v.vec_id <> q.vec_id),
    ranked as (select *, cast(row_number() over (partition by query_id order by score desc, vec_id) as int) as rank from pairs)
    select query_id, rank, vec_id, score from ranked where rank <= {topk.K}"""


def _mixing_sql() -> str:
    """Targets by the same closed form; taken and position from cumulative sizes over a source's order."""
    w, most, slopes = mixing.WEIGHTS, mixing.MOST, mixing.SLOPES
    pick = lambda xs, of: f"case {of} % {len(xs)} " + " ".join(f"when {i} then {x}" for i, x in enumerate(xs)) + " end"
    return f"""
    with sized as (select doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) as bigint) as size from documents),
    named as (select source, cast(sum(size) as bigint) as source_size, row_number() over (order by source nulls last) - 1 as nth from sized group by source),
    rooms as (select *, {pick(w, "nth")} as weight, source_size * {most} / ({pick(w, "nth")}) as room from named),
    levels as (select *, (sum(source_size) over () - coalesce(sum(source_size * {most}) over (order by room, nth rows between unbounded preceding and 1 preceding), 0)) / sum(weight) over (order by room, nth rows between current row and unbounded following) as level from rooms),
    targets as (select source, source_size, nth, least(source_size * {most}, weight * (select level from levels where level <= room order by room, nth limit 1)) as target from levels),
    placed as (select s.*, t.source_size, t.nth, t.target, cast(round(t.target) as bigint) as goal,
        cast(coalesce(sum(size) over (partition by s.source order by (((coalesce(doc_id, -1) % 2147483648 + 2147483648) % 2147483648) * 2654435761) % 4294967296, doc_id nulls first, size rows between unbounded preceding and 1 preceding), 0) as bigint) as before
        from sized s join targets t on s.source is not distinct from t.source),
    passed as (select *, case when source_size > 0 then goal // source_size else 0 end as passes from placed),
    shared as (select *, least(case when goal > 0 then (before + size / 2) / goal else 0 end, 1) as share, cast({pick(slopes, "nth")} as double) as slope from passed)
    select doc_id, size, source_size, cast(target as double) as target,
        cast(passes * size + least(greatest(goal - passes * source_size - before, 0), size) as bigint) as taken,
        case when slope = 0 then share else (sqrt((1 - slope) * (1 - slope) + slope * share * 4) - (1 - slope)) / (slope * 2) end as position
    from shared"""


#: The others have no form in SQL within reason: graphs, automata, merges, curves, files; tests/llm holds them against brute force.
ORACLE_SQL: dict[str, str] = {"op7_mixing": _mixing_sql(), "op4_topk": _topk_sql()}
