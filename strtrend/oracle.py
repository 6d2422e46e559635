"""DuckDB SQL of the workloads: shared pieces, put together by name."""

from __future__ import annotations

PIECES: dict[str, tuple[str, ...] | tuple[tuple[str, ...], str]] = {
    "near3": ((), "select src, unnest([a, b, c]) as dst from (select c_custkey as src, lead(c_custkey, 1) over w as a, lead(c_custkey, 2) over w as b, lead(c_custkey, 3) over w as c from customer window w as (partition by c_nationkey, c_mktsegment order by c_custkey))"),
    "hub3": ((), "select c_nationkey, c_custkey as dst from customer qualify row_number() over (partition by c_nationkey order by c_acctbal desc, c_custkey) <= 3"),
    "g1": (("near3", "hub3"), """select distinct src, dst from (select src, dst from near3 where dst is not null
        union all select dst, src from near3 where dst is not null and (src + dst) % 2 = 0
        union all select c_custkey, dst from customer join hub3 using (c_nationkey)) where src <> dst"""),
    "g2": ((), "select distinct src, dst from (select user_id as src, lag(user_id) over (partition by event_type, cast(ts as date) order by ts, event_id) as dst from events) where dst is not null and src <> dst"),
    "doc3": ((), "select src, unnest([a, b, c]) as dst from (select doc_id as src, lead(doc_id, 1) over w as a, lead(doc_id, 2) over w as b, lead(doc_id, 3) over w as c from documents window w as (partition by source, lang order by doc_id))"),
    "g3": (("doc3",), "select distinct src, dst from doc3 where dst is not null and src <> dst"),
    "speaker": ((), "select conv_id, turn, conv_id * 4 + case role when 'assistant' then 1 when 'system' then 2 when 'user' then 3 else 0 end as usr, text from conversations"),
    "g4": (("speaker",), "select distinct src, dst from (select usr as src, lag(usr) over (partition by conv_id order by turn) as dst from speaker) where dst is not null and src <> dst"),
    "lines": ((), "select concat_ws('-', l_orderkey, l_linenumber, l_partkey, l_suppkey, cast(l_quantity as bigint)) as mention_id, o_custkey as usr, l_partkey, o_orderdate as ts from lineitem join orders on l_orderkey = o_orderkey"),
    "k1": (("lines",), "select mention_id, usr, p_brand as topic, ts from lines join part on l_partkey = p_partkey"),
    "k2": (("lines",), "select mention_id, usr, cast(l_partkey as varchar) as topic, ts from lines"),
    "k3": (("lines",), "select mention_id, usr, cast(l_partkey * l_partkey * l_partkey // (select count(*) * count(*) from part) as varchar) as topic, ts from lines"),
    "k4": (("lines", "k1"), "select 'b:' || mention_id as mention_id, usr, 'b:' || topic as topic, ts from k1 union all select 'n:' || mention_id, usr, 'n:' || c_nationkey, ts from lines join customer on usr = c_custkey"),
    "k5": ((), "select cast(event_id as varchar) as mention_id, user_id as usr, json_extract_string(props, '$.k') as topic, ts from events"),
    "k5e": ((), "select cast(event_id as varchar) as mention_id, user_id as usr, event_type as topic, ts from events"),
    "k6d": ((), "select distinct doc_id as usr, regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') as topic from (select doc_id, unnest(string_split(text, ' ')) as w from documents) where length(regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g')) >= 6"),
    "k6c": (("speaker",), "select usr, topic from (select distinct conv_id, turn, usr, regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') as topic from (select conv_id, turn, usr, unnest(string_split(text, ' ')) as w from speaker)) where length(topic) >= 6"),
    "host": ((), "select page_id, cast('0x' || substr(md5(h), 1, 15) as bigint) as usr, html from (select page_id, lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) as h, html from pages) where h <> ''"),
    "k6p": (("host",), "select distinct page_id, usr, page_id || '-' || regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') as mention_id, regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') as topic from (select page_id, usr, unnest(regexp_extract_all(html, 'href=\"/([^\"]*)\"', 1)) as w from host) where regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') <> ''"),
    "g6": (("k6p",), "select a.usr as src, b.usr as dst from (select distinct usr, topic from k6p) a join (select distinct usr, topic from k6p) b on a.topic = b.topic and a.usr <> b.usr group by all having count(*) >= 6"),
    "k7": ((), "select doc_id as usr, cast(item_id as varchar) as topic from documents d join benchmark b on contains(d.text, b.text)"),
}


def scored(edges: str, mentions: str, tail: str, extra: dict[str, str] | None = None, where: str = "true") -> str:
    """tail over c (counts), e (edges), sc (scores) and r (ranks) of a graph and a log."""
    own = {
        "e": f"select src, dst from {edges}",
        "c": f"select topic, usr, count(*) as m from {mentions} where {where} group by topic, usr",
        "gs": "select a.topic, sum(a.m * b.m) as g from c a join e on a.usr = e.src join c b on b.topic = a.topic and b.usr = e.dst group by a.topic",
        "ss": "select topic, count(*) as users, sum(m) as f, sum(m * m) as s2 from c group by topic",
        "sc": "select ss.topic, users, cast(f as bigint) as f, cast(s2 as bigint) as s2, cast(coalesce(g, 0) as bigint) as g, cast(f * f - s2 - coalesce(g, 0) as bigint) as h from ss left join gs using (topic)",
        "r": "select topic, cast(row_number() over (order by f desc, md5(topic), topic) - 1 as integer) as rank_f, cast(row_number() over (order by g desc, md5(topic), topic) - 1 as integer) as rank_g, cast(row_number() over (order by h desc, md5(topic), topic) - 1 as integer) as rank_h from sc",
    }
    return build([edges, mentions], own | (extra or {}), tail)


def build(needs: list[str], own: dict[str, str], tail: str) -> str:
    done: dict[str, str] = {}

    def add(name: str) -> None:
        if name in PIECES and name not in done:
            for n in PIECES[name][0]:
                add(n)
            done[name] = PIECES[name][1]

    for n in needs:
        add(n)
    return "with " + ",\n".join(f"{k} as ({v})" for k, v in {**done, **own}.items()) + "\n" + tail


def top(by: str, k: int = 10) -> str:
    return f"select cast(rank_{by} as integer) as place, topic, {by} as score from r join sc using (topic) where rank_{by} < {k}"


#: Vectors to the five of largest cosine, and their labels as mentions.
KNN = """nv as (select vec_id, embedding::double[] as x, sqrt(list_inner_product(embedding::double[], embedding::double[])) as n from embeddings),
g5 as (select src, dst from (select a.vec_id as src, b.vec_id as dst, round(list_inner_product(a.x, b.x) / a.n / b.n, 9) as cos from nv a join nv b on a.vec_id <> b.vec_id)
       qualify row_number() over (partition by src order by cos desc, dst) <= 5),
kl as (select vec_id as usr, cast(label as varchar) as topic from embeddings)"""
WEIGHTS = "select src as usr, dst as nbr, count(*) as w from (select src, dst from e union all select dst, src from e) group by all"
BEFORE = "(b.ts < a.ts or (b.ts = a.ts and b.mention_id < a.mention_id))"


def replayed(mentions: str, tail: str) -> str:
    own = {
        "e": "select src, dst from g2",
        "w": WEIGHTS,
        "dg": f"select a.topic, a.mention_id, sum(w.w) as d from {mentions} a join w on w.usr = a.usr join {mentions} b on b.topic = a.topic and b.usr = w.nbr and {BEFORE} group by all",
        "own_": f"select topic, usr, ts, mention_id, row_number() over (partition by topic order by ts, mention_id) - 1 as seen, row_number() over (partition by topic, usr order by ts, mention_id) - 1 as mine from {mentions}",
        "rep": """select o.topic, o.usr, o.ts, o.mention_id, o.seen + 1 as f,
            cast(sum(coalesce(d, 0)) over t as bigint) as g, cast(sum(2 * o.seen - 2 * o.mine - coalesce(d, 0)) over t as bigint) as h
            from own_ o left join dg using (topic, mention_id) window t as (partition by o.topic order by o.ts, o.mention_id)""",
    }
    return build(["g2", mentions], own, tail)


def sampled(by: str, grid: tuple[float, ...], ks: tuple[int, ...], seed: int = 0) -> str:
    """Average precision of sampled top lists, for each rate and list length."""
    extra = {
        "ps": f"select unnest([{', '.join(map(str, grid))}]::double[]) as p",
        "ks": f"select unnest([{', '.join(map(str, ks))}]) as k",
        "kept": "select p, topic, usr, count(*) as m from k3 join ps on cast('0x' || substr(md5('{seed}|' || mention_id), 1, 8) as bigint) / 4294967296.0 < p group by all".replace("{seed}", str(seed)),
        "kg": "select a.p, a.topic, sum(a.m * b.m) as g from kept a join e on a.usr = e.src join kept b on b.p = a.p and b.topic = a.topic and b.usr = e.dst group by all",
        "kf": "select p, topic, sum(m) as f, sum(m * m) as s2 from kept group by all",
        "kr": f"select p, topic, row_number() over (partition by p order by x desc, md5(topic), topic) - 1 as place from (select kf.p, kf.topic, {'coalesce(g, 0)' if by == 'g' else 'f * f - s2 - coalesce(g, 0)'} as x from kf left join kg using (p, topic)) where x > 0",
        "hits": f"select p, k, place, row_number() over (partition by p, k order by place) as n from kr join r using (topic) join ks on place < k and rank_{by} < k",
    }
    return scored("g1", "k3", "select ps.p, ks.k, round(coalesce(sum(n / (place + 1)), 0) / least(ks.k, (select count(*) from sc)), 6) as ap from ps cross join ks left join hits on hits.p = ps.p and hits.k = ks.k group by ps.p, ks.k", extra)


def sybil(sizes: tuple[int, ...], topic: str, m: int, tail: str) -> str:
    own = {
        "e0": "select src, dst from g1",
        "ns": f"select unnest([{', '.join(map(str, sizes))}]) as n",
        "fk": f"select n, 1000000000 + i as usr from ns, range(0, {max(sizes)}) t(i) where i < n",
        "inner_": "select a.n, a.usr as src, b.usr as dst from fk a join fk b on a.n = b.n and a.usr <> b.usr where cast('0x' || substr(md5('0|' || a.usr || '|' || b.usr), 1, 8) as bigint) / 4294967296.0 < 0.5",
        "real_": "select usr, row_number() over (order by md5(cast(usr as varchar)), usr) - 1 as i from (select src as usr from e0 union select dst from e0)",
        "e": "select n, src, dst from ns, e0 union all select * from inner_ union all select n, 1000000000 + i // 2, usr from ns, real_ where i < 2 * n",
        "c": f"select n, topic, usr, count(*) as m from ns, k1 group by all union all select n, '{topic}', usr, {m} from fk",
        "gs": "select a.n, a.topic, sum(a.m * b.m) as g from c a join e on e.n = a.n and a.usr = e.src join c b on b.n = a.n and b.topic = a.topic and b.usr = e.dst group by all",
        "sc": "select s.n, s.topic, f, coalesce(g, 0) as g, f * f - s2 - coalesce(g, 0) as h from (select n, topic, sum(m) as f, sum(m * m) as s2 from c group by all) s left join gs using (n, topic)",
        "r": "select n, topic, " + ", ".join(f"cast(row_number() over (partition by n order by {b} desc, md5(topic), topic) - 1 as integer) as rank_{b}" for b in "fgh") + " from sc",
        "sw": f"select cast(n as integer) as n_fake, rank_f, rank_g, rank_h from r where topic = '{topic}'",
    }
    return build(["g1", "k1"], own, tail)
