"""SQL, for DuckDB, of the queries in queries.py. It shares no code with the plans: families are rebuilt, and whole mining runs over
families with unique labels are recursions over bit masks.
"""

from __future__ import annotations

_MARKET = """
  select p_brand, p_type, {v} as v, avg(l_quantity) as q
  from lineitem join part on p_partkey = l_partkey join orders on o_orderkey = l_orderkey join customer on c_custkey = o_custkey
    join nation on n_nationkey = c_nationkey group by all
"""
_NEAR = """
  select {on}, x.v as a, y.v as b, case when abs(x.q - y.q) <= {close} then '1' else '2' end as elabel
  from means x join means y using ({on}) where x.v < y.v and abs(x.q - y.q) <= {wide}
"""


def _means(source: str, on: str, close: float, wide: float) -> tuple[str, str, str, str]:
    return source, f"select {on}, v, cast(v as varchar) as vlabel from means", _NEAR.format(on=on, close=close, wide=wide), on


def _session(hours: int) -> tuple[str, str, str, str]:
    means = f"""
  select user_id, event_type || '/' || cast(hour(ts) // {hours} as varchar) as v, epoch_us(ts) as us, lag(epoch_us(ts)) over w as us0,
    lag(event_type || '/' || cast(hour(ts) // {hours} as varchar)) over w as was
  from events window w as (partition by user_id order by ts, event_id)"""
    edges = "select user_id, least(v, was) as a, greatest(v, was) as b, case when us - us0 <= 21600000000 then '1' else '2' end as elabel from means where was <> v"
    return means, "select distinct user_id, v, v as vlabel from means", edges, "user_id"


_WORDS = "list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda t: length(t) >= 2)"
_VOCABULARY = f"""
  select lang, word from (
    select lang, word, row_number() over (partition by lang order by n desc, word) as r
    from (select lang, word, count(*) as n from (select lang, unnest(list_distinct({_WORDS})) as word from documents) group by all)) where r <= 10
"""
_PLACED = "select {key}, {more} unnest(list_transform(range(1, least(100, len(w)) + 1), lambda k: {{'place': k, 'word': w[k]}}), recursive := true) from (select *, " + _WORDS.replace("{", "{{").replace("}", "}}") + " as w from {table})"
_PLACED_WHOLE = _PLACED.replace("least(100, len(w))", "len(w)")
_STEPS = "select x.{key}, least(x.word, y.word) as a, greatest(x.word, y.word) as b, '1' as elabel from means x join means y using ({key}) where y.place - x.place between 1 and 3 and x.word <> y.word"

#: For each family: an intermediate query, its vertices (key, v, vlabel), its edges (key, a, b, elabel) and its key.
FAMILIES: dict[str, tuple[str, str, str, str]] = {
    "market": _means(_MARKET.format(v="c_mktsegment"), "p_brand, p_type", 1, 3),
    "market_region": _means(_MARKET.format(v="cast(n_regionkey as varchar)"), "p_brand, p_type", 1, 3),
    "market_wide": _means(_MARKET.format(v="c_mktsegment || '/' || cast(n_regionkey as varchar)"), "p_brand, p_type", 0.5, 1),
    "supply": _means("select strftime(l_shipdate, '%Y-%m') as month, s_nationkey as v, avg(l_quantity) as q from lineitem join supplier on s_suppkey = l_suppkey where l_shipdate is not null group by all", "month", 0.25, 0.5),
    "session": _session(6),
    "session_half": _session(12),
    "order": (
        "select distinct l_orderkey, l_partkey as v, l_returnflag as flag from lineitem",
        "select distinct l_orderkey, v, p_type as vlabel from means join part on p_partkey = v",
        "select x.l_orderkey, x.v as a, y.v as b, x.flag as elabel from means x join means y on x.l_orderkey = y.l_orderkey and x.flag = y.flag and x.v < y.v",
        "l_orderkey",
    ),
    "basket": (
        "select distinct o_custkey, l_orderkey, l_partkey as v, l_returnflag as flag from lineitem join orders on o_orderkey = l_orderkey",
        "select distinct o_custkey, v, p_brand as vlabel from means join part on p_partkey = v",
        "select x.o_custkey, x.v as a, y.v as b, case when x.flag = y.flag then '1' else '2' end as elabel from means x join means y on x.l_orderkey = y.l_orderkey and x.v < y.v",
        "o_custkey",
    ),
    "page": (
        "select page_id, regexp_extract_all(html, '<([a-z0-9]+)', 1) as tags from pages",
        "select distinct page_id, unnest(tags) as v, v as vlabel from means",
        "select page_id, least(x, y) as a, greatest(x, y) as b, '1' as elabel from (select page_id, unnest(tags[:-2]) as x, unnest(tags[2:]) as y from means) where x <> y",
        "page_id",
    ),
    "doc": (
        f"with vocabulary as ({_VOCABULARY}) select doc_id, place, word from ({_PLACED.format(key='doc_id', more='lang,', table='documents')}) join vocabulary using (lang, word)",
        "select distinct doc_id, word as v, word as vlabel from means",
        _STEPS.format(key="doc_id"),
        "doc_id",
    ),
    "bench": (
        f"with vocabulary as (select distinct word from ({_VOCABULARY})) select item_id, place, word from ({_PLACED.format(key='item_id', more='', table='benchmark')}) join vocabulary using (word)",
        "select distinct item_id, word as v, word as vlabel from means",
        _STEPS.format(key="item_id"),
        "item_id",
    ),
    "dialogue": (
        "select conv_id, role as v, lag(role) over (partition by conv_id order by turn) as was from conversations",
        "select distinct conv_id, v, v as vlabel from means where v is not null",
        "select conv_id, least(v, was) as a, greatest(v, was) as b, '1' as elabel from means where was <> v",
        "conv_id",
    ),
    "neighbour": (
        "select vec_id // 10 as family, vec_id as v, cast(label as varchar) as vlabel, list_transform(embedding, lambda x: cast(x as double)) as x from embeddings",
        "select family, v, vlabel from means",
        "select l.family, l.v as a, r.v as b, '1' as elabel from means l join means r on l.family = r.family and l.v < r.v where round(list_dot_product(l.x, r.x) / (sqrt(list_dot_product(l.x, l.x)) * sqrt(list_dot_product(r.x, r.x))), 6) >= 0.1",
        "family",
    ),
}


_SHARED = f"select word from (select unnest(list_distinct({_WORDS})) as word from documents) group by word order by count(*) desc, word limit 150"
FAMILIES["doc_shared"] = (
    f"with vocabulary as ({_SHARED}) select doc_id, place, word from ({_PLACED_WHOLE.format(key='doc_id', more='', table='documents')}) join vocabulary using (word)",
    "select distinct doc_id, word as v, word as vlabel from means",
    _STEPS.format(key="doc_id"),
    "doc_id",
)
for _name, _key, _old in (("doc", "doc_id", _PLACED.format(key="doc_id", more="lang,", table="documents")), ("bench", "item_id", _PLACED.format(key="item_id", more="", table="benchmark"))):
    _placed = _PLACED_WHOLE.format(key=_key, more="lang," if _name == "doc" else "", table="documents" if _name == "doc" else "benchmark")
    FAMILIES[f"{_name}_whole"] = (FAMILIES[_name][0].replace(_old, _placed), *FAMILIES[_name][1:])


def parts(name: str) -> str:
    """Common tables raw_v and raw_e of a family."""
    means, v, e, key = FAMILIES[name]
    return f"means as ({means}), raw_v as (select distinct * from ({v})), raw_e as ({e})"


def coded(name: str) -> str:
    """Common tables v (graph_id, vid, vlabel) and e (graph_id, src, dst, elabel), with codes."""
    key = FAMILIES[name][3]
    return f"""{parts(name)},
keys as (select {key}, row_number() over (order by {key}) - 1 as graph_id from (select distinct {key} from raw_v)),
vcodes as (select vlabel as label, row_number() over (order by vlabel) - 1 as code from (select distinct vlabel from raw_v)),
ecodes as (select elabel as label, row_number() over (order by elabel) - 1 as code from (select distinct elabel from raw_e)),
nv as (select graph_id, v, dense_rank() over (partition by graph_id order by v) - 1 as vid, code from raw_v join keys using ({key}) join vcodes on vlabel = label),
v as (select cast(graph_id as bigint) as graph_id, cast(vid as integer) as vid, cast(code as integer) as vlabel from nv),
e as (
  select cast(graph_id as bigint) as graph_id, cast(least(x.vid, y.vid) as integer) as src, cast(greatest(x.vid, y.vid) as integer) as dst, cast(min(c.code) as integer) as elabel
  from raw_e join keys using ({key}) join nv x using (graph_id) join nv y using (graph_id) join ecodes c on c.label = elabel
  where x.v = a and y.v = b and a <> b group by all)"""


def vertices_sql(name: str) -> str:
    return f"with {coded(name)} select * from v"


def edges_sql(name: str) -> str:
    return f"with {coded(name)} select * from e"


TYPED = """typed as (
  select e.graph_id, least(x.vlabel, y.vlabel) as a, greatest(x.vlabel, y.vlabel) as b, elabel as l,
    case when x.vlabel <= y.vlabel then src else dst end as x, case when x.vlabel <= y.vlabel then dst else src end as y
  from e join v x on x.graph_id = e.graph_id and x.vid = src join v y on y.graph_id = e.graph_id and y.vid = dst)"""


def edge_supports_sql(name: str, beta: int) -> str:
    exact = "select a, b, l, count(distinct graph_id) as type_support from typed group by all"
    if not beta:
        return f"with {coded(name)}, {TYPED} select a, b, l, type_support as support, type_support from ({exact})"
    return f"""with {coded(name)}, {TYPED}, t as ({exact}), held as (select graph_id, vlabel, count(*) as n from v group by all),
together as (select x.vlabel as a, y.vlabel as b, count(*) as support from held x join held y using (graph_id) where x.vlabel < y.vlabel or (x.vlabel = y.vlabel and x.n >= 2) group by all)
select a, b, l, support, type_support from t join together using (a, b)"""


def mined(name: str, gamma: int, beta: int, alpha: int | None, max_edges: int = 62, graphs: str = "true") -> str:
    """Over the graphs for which a condition on graph_id holds, common tables up to found (m, vm) and told (pattern, n_vertices, n_edges, support, min_type_support, exact_support, m), for families whose vertices are their labels."""
    key = FAMILIES[name][3]
    need = 0 if alpha is None else gamma - alpha
    supported = "list_filter(gl, lambda g: bit_count({m} & ~g.e) <= %d and ({v} & ~g.v) = 0)" % beta
    least = "list_min(list_transform(list_filter(places, lambda k: ({m} >> k) & 1 = 1), lambda k: len(list_filter(" + supported + ", lambda g: (g.e >> k) & 1 = 1))))"
    holds = f"len({supported}) >= {gamma} and {least} >= {need}"
    one, more = dict(m="one.bit", v="one.ends"), dict(m="(p.m | one.bit)", v="(p.vm | one.ends)")
    return f"""{parts(name)},
short as (select {key}, a, b, min(elabel) as elabel from raw_e where a <> b group by all),
lab as (select vlabel, row_number() over (order by vlabel) - 1 as c from (select distinct vlabel from raw_v)),
typ as (select a, b, elabel, row_number() over (order by a, b, elabel) - 1 as t from (select cast(a as varchar) as a, cast(b as varchar) as b, elabel from short group by all having count(*) >= {max(need, 1)})),
ones as (
  select typ.t, cast(1 as bigint) << cast(typ.t as bigint) as bit, (cast(1 as bigint) << cast(x.c as bigint)) | (cast(1 as bigint) << cast(y.c as bigint)) as ends,
    (select bit_or(cast(1 as bigint) << cast(o.t as bigint)) from typ o where o.a = typ.a and o.b = typ.b) as pair, typ.a || '-' || typ.b || ':' || elabel as name
  from typ join lab x on x.vlabel = typ.a join lab y on y.vlabel = typ.b),
gv as (select {key}, bit_or(cast(1 as bigint) << cast(c as bigint)) as v from raw_v join lab using (vlabel) group by all),
ge as (select {key}, bit_or(cast(1 as bigint) << cast(t as bigint)) as e from short join typ on typ.a = cast(short.a as varchar) and typ.b = cast(short.b as varchar) and typ.elabel = short.elabel group by all),
hosts as (select list({{'e': coalesce(e, 0), 'v': v}}) as gl, (select list(cast(t as bigint) order by t) from typ) as places, (select list(name order by t) from ones) as names from gv left join ge using ({key})
  join (select {key}, row_number() over (order by {key}) - 1 as graph_id from (select distinct {key} from raw_v)) using ({key}) where {graphs}),
found(m, vm) as (
  select one.bit, one.ends from ones one, hosts where {holds.format(**one)}
  union
  select p.m | one.bit, p.vm | one.ends from found p, ones one, hosts
  where p.vm & one.ends <> 0 and p.m & one.pair = 0 and bit_count(p.m) < {max_edges} and {holds.format(**more)}),
told as (
  select array_to_string(list_sort(list_transform(list_filter(places, lambda k: (m >> k) & 1 = 1), lambda k: names[k + 1])), ' ') as pattern,
    cast(bit_count(vm) as integer) as n_vertices, cast(bit_count(m) as integer) as n_edges, cast(len({supported.format(m="m", v="vm")}) as bigint) as support,
    cast({least.format(m="m", v="vm")} as bigint) as min_type_support, cast(len(list_filter(gl, lambda g: m & ~g.e = 0 and vm & ~g.v = 0)) as bigint) as exact_support, m
  from found, hosts),
top as (
  select * from told where not exists (
    select 1 from told l, ones where l.m = told.m | ones.bit and told.m & ones.bit = 0))"""


def mine_sql(name: str, gamma: int, beta: int, alpha: int | None, max_edges: int = 62, source: str = "told", where: str = "true") -> str:
    return f"with recursive {mined(name, gamma, beta, alpha, max_edges)} select pattern, n_vertices, n_edges, support, min_type_support from {source} where {where}"


def rows_sql(settings: list[tuple[str, int, int, int | None]], select: str) -> str:
    """For settings (family, gamma, beta, alpha) the same select, over told and top, of each."""
    one = lambda name, g, b, a: f"select '{name}' as family, '({g},{b},{a})' as setting, x.* from (with recursive {mined(name, g, b, a)} {select}) x"
    return " union all ".join(one(*setting) for setting in settings)


SIZES = """select count(*) as patterns, (select count(*) from top) as maximal, max(n_edges) as most_edges, max(n_vertices) as most_vertices from told"""


def _scored(gamma: int, beta: int, alpha: int) -> str:
    """Common tables up to scored (graph_id, member, training, score)."""
    run = mined("market", gamma, beta, alpha, graphs="graph_id % 4 <> 3")
    rest = coded("market")[len(parts("market")) :]
    return f"""{run}{rest},
moved as (select e.graph_id, e.src, e.dst, e.elabel, n, 1 + e.graph_id % greatest(n - 1, 1) as far from e join (select graph_id, count(*) as n from v group by 1) using (graph_id)),
lines as (
  select graph_id, src, dst, elabel from e union all
  select graph_id + 1000000000, least((src + far) % n, (dst + far) % n), greatest((src + far) % n, (dst + far) % n), (elabel + (src + dst + graph_id) % 2) % (select count(*) from ecodes) from moved),
corners as (select graph_id, vid, vlabel from v union all select graph_id + 1000000000, vid, vlabel from v),
shown as (
  select l.graph_id, typ.t from lines l join corners x on x.graph_id = l.graph_id and x.vid = src join corners y on y.graph_id = l.graph_id and y.vid = dst
    join vcodes a on a.code = x.vlabel join vcodes b on b.code = y.vlabel join ecodes k on k.code = elabel
    join typ on typ.a = least(a.label, b.label) and typ.b = greatest(a.label, b.label) and typ.elabel = k.label),
masks as (
  select graph_id, coalesce(e, 0) as e, v from (
    select graph_id, bit_or(cast(1 as bigint) << cast(c as bigint)) as v from corners join vcodes on code = corners.vlabel join lab on lab.vlabel = label group by 1)
  left join (select graph_id, bit_or(cast(1 as bigint) << cast(t as bigint)) as e from shown group by 1) using (graph_id)),
model as (select top.m, found.vm from top join found on found.m = top.m),
scored as (
  select graph_id, graph_id < 1000000000 as member, graph_id < 1000000000 and graph_id % 4 <> 3 as training,
    (select count(*) filter (bit_count(model.m & ~masks.e) <= {beta} and (model.vm & ~masks.v) = 0) from model) * 1.0 / greatest((select count(*) from model), 1) as score from masks)"""


def scores_sql(gamma: int, beta: int, alpha: int) -> str:
    """(graph_id, member, training, score) of the market graphs and as many arbitrary ones, by the maximal patterns of three quarters of the former."""
    return f"with recursive {_scored(gamma, beta, alpha)} select graph_id, member, training, round(cast(score as double), 6) as score from scored"


def accuracy_sql(method: str, gamma: int, beta: int, alpha: int) -> str:
    return f"""select * from (with recursive {_scored(gamma, beta, alpha)}, cut as (select quantile_cont(cast(score as double), 0.05) as threshold from scored where training)
select '{method}' as method, round(avg(case when (score >= threshold) = member then 1.0 else 0.0 end), 6) as accuracy, count(*) as n, (select count(*) from model) as patterns from scored, cut where not training and graph_id % 4 = 3)"""
