"""SQL of the workloads, for an independent engine: closed forms where there are some, keyed recursion elsewhere."""

from __future__ import annotations

CYCLE = ("ACGT" * 7)[:26]
LETTERS = f"translate(lower(regexp_replace(coalesce(text,''),'[^A-Za-z]','','g')),'abcdefghijklmnopqrstuvwxyz','{CYCLE}')"
SIZE, STEP = "case doc_id % 3 when 0 then 76 when 1 then 100 else 114 end", "case doc_id % 3 when 0 then 40 else 60 end"


def reads(size: str, step: str, where: str = "true", start: bool = False) -> str:
    return f"""select doc_id * 268435456 + j as read_id, substr(s, (least(j * hop, last) + 1)::int, size::int) as seq, doc_id as origin{", least(j * hop, last) as start" if start else ""} from
        (select *, unnest(range(0, (last + hop - 1) // hop + 1)) as j from
            (select doc_id, s, size, hop, greatest(length(s) - size, 0) as last from
                (select doc_id, {LETTERS} as s, ({size})::bigint as size, ({step})::bigint as hop from documents where {where})))"""


MIXED, SPARSE = reads(SIZE, STEP), reads("100", "100")


def kmers(reads_sql: str, k: int = 31) -> str:
    return f"select read_id, substr(seq, i, {k}) as kmer from (select read_id, seq, unnest(range(1, length(seq) - {k} + 2)) as i from ({reads_sql}) where length(seq) >= {k})"


def components(edges: str, vertices: str = "select null::bigint as v where false") -> str:
    """(id, component) for edges (a, b)."""
    return f"""with recursive pairs as materialized ({edges}),
        e as materialized (select a as s, b as t from pairs union select b, a from pairs union select a, a from pairs union select b, b from pairs union select v, v from ({vertices})),
        cc(v, l) using key (v) as (select s, min(least(s, t)) from e group by s
            union select e.t, min(cc.l) from cc join e on cc.v = e.s join recurring.cc r on r.v = e.t where cc.l < r.l group by e.t)
        select v::bigint as id, l::bigint as component from cc"""


def bins(kmer_sql: str, every: str | None = None) -> str:
    """(read_id, component) over star links of shared k-mers."""
    links = f"k as materialized (select distinct read_id, kmer from ({kmer_sql})), m as (select kmer, min(read_id) as lo from k group by kmer having count(*) > 1)"
    own = every or "select distinct read_id from k"
    return f"""with recursive {links},
        pairs as materialized (select distinct read_id as a, lo as b from k join m using (kmer) where read_id <> lo),
        e as materialized (select a as s, b as t from pairs union select b, a from pairs union select read_id, read_id from ({own})),
        cc(v, l) using key (v) as (select s, min(least(s, t)) from e group by s
            union select e.t, min(cc.l) from cc join e on cc.v = e.s join recurring.cc r on r.v = e.t where cc.l < r.l group by e.t)
        select v::bigint as read_id, l::bigint as component from cc"""


def order_part(least: int) -> str:
    return f"select distinct l_orderkey * 2 as a, l_partkey * 2 + 1 as b from lineitem where l_quantity >= {least}"


def power(scale: int, factor: int) -> str:
    x = "('0x' || substr(md5(id || '-' || lvl), 1, 7))::bigint / 268435456.0"
    return f"""select sum(case when x >= 0.76 then 1 << ({scale} - 1 - lvl) else 0 end)::bigint as a, sum(case when (x >= 0.57 and x < 0.76) or x >= 0.95 then 1 << ({scale} - 1 - lvl) else 0 end)::bigint as b
        from (select id, lvl, {x} as x from range({factor << scale}) r(id), range({scale}) l(lvl)) group by id"""


def words8(table: str, key: str) -> str:
    return f"""select {key} as read_id, array_to_string(w[i:i+7], ' ') as kmer from (select {key}, w, unnest(range(1, len(w) - 6)) as i from
        (select {key}, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[ \\n\\r\\t]+'), lambda x: x <> '') as w from {table}) where len(w) >= 8)"""


GEO_EDGES = """select c_custkey * 4 as a, c_nationkey::bigint * 4 + 2 as b from customer union all select s_suppkey * 4 + 1, s_nationkey::bigint * 4 + 2 from supplier
    union all select n_nationkey::bigint * 4 + 2, n_regionkey::bigint * 4 + 3 from nation"""
GEO_VERTICES = "select r_regionkey::bigint * 4 + 3 as v from region"
GEO = components(GEO_EDGES, GEO_VERTICES)
STARS_W6 = """with o as (select o_orderkey * 2 as k, min(o_orderkey * 2) over (partition by o_custkey) as lo, o_custkey * 2 + 1 as c from orders)
    select k as id, least(lo, c) as component from o union select c, least(lo, c) from o"""
TRIPLES_PART = f"with e as ({order_part(46)}), tr as (select a as p, b as q, a as u from e union all select b, a, b from e union all select v, v, v from (select a as v from e union select b from e))"
W3_GRAMS = f"select doc_id as read_id, kmer from (select doc_id, substr(s, i, 31) as kmer from (select doc_id, s, unnest(range(1, length(s) - 29)) as i from (select doc_id, {LETTERS} as s from documents) where length(s) >= 31))"
SUMMARY = ", s as (select p, min(q) as mn, max(q) as mx, count(*) as size from tr group by p)"


def renamed(sql: str) -> str:
    return f"select read_id, component from ({sql})"


SHORT = "select read_id from ({})"

ORACLES: dict[str, str] = {
    "read_bins": bins(kmers(MIXED), SHORT.format(MIXED)),
    "read_bins_sparse": bins(kmers(SPARSE), SHORT.format(SPARSE)),
    "read_bins_payload": bins(kmers(MIXED), SHORT.format(MIXED)),
    "doc_bins_char31": bins(W3_GRAMS),
    "doc_bins_word8": bins(words8("documents", "doc_id")),
    "cc_order_customer": STARS_W6,
    "cc_full_order_customer": STARS_W6,
    **{f"cc_{n}order_part": components(order_part(46)) for n in ("full_", "active_", "balanced_", "split_", "single_exchange_", "")},
    "cc_sorted_order_part": components("select distinct l_orderkey * 2 as a, l_partkey * 2 + 1 as b from lineitem"),
    "cc_order_part_all": components("select distinct l_orderkey * 2 as a, l_partkey * 2 + 1 as b from lineitem"),
    "cc_event_chain": "select event_id as id, min(event_id) over (partition by user_id) as component from events where user_id in (select user_id from events group by user_id having count(*) > 1)",
    "cc_order_chain": "select o_orderkey as id, (select min(o_orderkey) from orders) as component from orders",
    "cc_conversation": "select (conv_id * 1048576 + turn)::bigint as id, min(conv_id * 1048576 + turn) over (partition by conv_id)::bigint as component from conversations",
    "cc_event_session": """with x as (select event_id, user_id, ts, coalesce(epoch_us(ts) - lag(epoch_us(ts)) over w < 1800000000, false) as near from events window w as (partition by user_id order by ts, event_id)),
        g as (select *, sum(case when near then 0 else 1 end) over (partition by user_id order by ts, event_id) as grp from x)
        select event_id as id, min(event_id) over (partition by user_id, grp) as component from g qualify count(*) over (partition by user_id, grp) > 1""",
    "cc_geo": GEO,
    "cc_embedding": components("select a.vec_id as a, b.vec_id as b from embeddings a, embeddings b where a.vec_id < b.vec_id and list_dot_product(a.embedding::double[], b.embedding::double[]) > 0.4", "select vec_id as v from embeddings"),
    "cc_page_host": components("with p as (select page_id, regexp_extract(url, '^[a-zA-Z]+://([^/:?#]+)', 1) as host from pages) select page_id * 2 as a, min(page_id) over (partition by host) * 2 + 1 as b from p"),
    "cc_doc_benchmark": components(f"select distinct d.read_id * 2 as a, b.read_id * 2 + 1 as b from ({words8('documents', 'doc_id')}) d join ({words8('benchmark', 'item_id')}) b using (kmer)", "select item_id * 2 + 1 as v from benchmark"),
    "powerlaw_components": components(power(12, 2)),
    "powerlaw_edges": f"select a as src, b as dst from ({power(10, 4)})",
    "bfs_components": GEO,
    "bfs_powerlaw": components(power(12, 16)),
    "bfs_levels": f"""with recursive arcs as materialized (select a as s, b as t from ({GEO_EDGES}) union select b, a from ({GEO_EDGES})),
        f(id, level) as (select 3::bigint, 0 union select t, level + 1 from f join arcs on s = id where level < 6) select id, min(level)::int as level from f group by id""",
    "hybrid_components": components(power(12, 2)),
    "hooking_components": components(order_part(46)),
    "flooding_components": GEO,
    "cc_init_triples": """with e as (select distinct o_orderkey * 2 as a, o_custkey * 2 + 1 as b from orders)
        select a as p, b as q, a as u from e union all select b, a, b from e union all select v, v, v from (select a as v from e union select b from e)""",
    "bucket_summary_first_sweep": TRIPLES_PART + " select p, min(q) as mn, max(q) as mx, count(*) as size from tr group by p",
    "one_sweep_rewrite": TRIPLES_PART + SUMMARY + """ select case when mn = mx then least(p, mn) else q end as p, case when mn = mx then least(p, mn) else mn end as q, u from tr join s using (p)
        union all select p, q, null from (select p, mn as q from s where mn < mx and mn <> p union select mn, p from s where mn < mx and mn <> p)""",
    "sorted_buckets_span": TRIPLES_PART + " select p, min(q) as m from tr group by p",
    "boundary_scan_minima": """with r as (select l_orderkey // 500 as task, l_orderkey // 700 as p, l_partkey as mn from lineitem), m as (select p, min(mn) as mn from r group by p), b as (select task, min(p) as first_p, max(p) as last_p from r group by task)
        select task, first_p, f.mn as first_min, last_p, l.mn as last_min from b join m f on f.p = first_p join m l on l.p = last_p""",
    "load_stats_spread": "select count(*) // 8 as min_rows, ceil(count(*) / 8.0)::bigint as max_rows from lineitem",
    "dataset_sizes": " union all ".join(
        f"""select '{name}' as dataset, (select count(*) from r{n})::bigint as reads, (select count(*) from k{n})::bigint as triples, (select count(*) * 16 from k{n})::bigint as bytes, (select count(distinct component) from b{n})::bigint as components"""
        for n, name in enumerate(("D1", "D2", "D3", "D4", "D5", "D6"))
    ),
    "reads_cut": MIXED,
    "kmer_counts": f"select kmer, count(*) as n from ({kmers(MIXED)}) group by kmer having count(*) >= 8",
    "kmer_pack": "select distinct list_reduce(list_prepend(0::bigint, list_transform(string_split(translate(kmer, 'ACGT', '0123'), ''), lambda x: x::bigint)), lambda a, x: a * 4 + x) as packed, kmer from (" + kmers(MIXED) + ")",
    "debruijn_edges": f"select distinct substr(kmer, 1, 15) as src, substr(kmer, 2, 15) as dst from ({kmers(MIXED, 16)})",
    "read_star_links": f"with k as (select distinct read_id, kmer from ({kmers(MIXED)})) select distinct read_id as src, lo as dst from (select read_id, min(read_id) over (partition by kmer) as lo from k) where read_id <> lo",
    "read_pair_members": f"with k as (select distinct read_id, kmer from ({kmers(MIXED)})) select read_id, kmer, r_min from (select read_id, kmer, min(read_id) over (partition by kmer) as r_min, count(*) over (partition by kmer) as n from k) where n > 1",
    "read_init_triples": f"with k as (select distinct read_id, kmer from ({kmers(MIXED)})) select read_id as p, min(read_id) over (partition by kmer) as q, kmer as u from k",
    "kmer_bins": f"with b as ({bins(kmers(MIXED))}), k as (select distinct read_id, kmer from ({kmers(MIXED)})) select component, count(distinct kmer) as kmers from k join b using (read_id) group by component",
    "claim4_equivalence": f"select count(distinct component) as bins, 0::bigint as split_bins, count(distinct component) as kmer_components, 0::bigint as split_components from ({bins(kmers(MIXED))})",
    "debruijn_components": f"with b as ({bins(kmers(MIXED))}), k as (select distinct read_id, kmer from ({kmers(MIXED)})), c as (select component, count(distinct kmer) as size from k join b using (read_id) group by component) select size, count(*) as components from c group by size",
    "bin_shards": f"select ('0x' || substr(md5(component::varchar), 1, 2))::bigint % 8 as shard, count(*) as reads, count(distinct component) as bins from ({bins(kmers(MIXED), SHORT.format(MIXED))}) group by 1",
    "bin_quality": f"select component, count(*) as labelled, sum(quality)::bigint as good from ({bins(W3_GRAMS)}) join labels on doc_id = read_id group by component",
}

_D = []
for _n, _s in enumerate((1, 2, 5, 8, 12, 20)):
    _r = reads(SIZE, STEP, f"regexp_extract(source, '([0-9]+)$', 1)::int < {_s}")
    _D += [f"r{_n} as materialized ({_r})", f"k{_n} as materialized (select distinct read_id, kmer from ({kmers(f'select * from r{_n}')}))", f"b{_n} as materialized ({bins(f'select * from k{_n}')})"]
ORACLES["dataset_sizes"] = "with " + ", ".join(_D) + " " + ORACLES["dataset_sizes"]
