"""Registered queries of the corpus operators and, where SQL expresses them, their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repnn.llm import decontam, langmix, neardup, packing, puquality, secrets, tokencount, topk, urlfilter, warc
from repnn.llm.common import crc_fold, read_table

#: start and length, in seconds, of the made-up fetch times (the tables hold none)
FETCH_START, FETCH_SPAN, FETCH_STEP = 1_700_000_000, 20 * 86_400, 9_973


def op1_secret_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return secrets.digest(secrets.scan_secrets(read_table(spark, sf_dir, "documents")))


def op2_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents"))


def op3_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    return topk.search(read_table(spark, sf_dir, "embeddings"), k=10, every=100)


def op4_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return neardup.components(read_table(spark, sf_dir, "documents"), words=2, percent=80)


def op5_contamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.contamination(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "benchmark"))
    return found.drop("text_hash")


def op6_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, records = warc.archive_pages(read_table(spark, sf_dir, "pages"))
    return records.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def captures_and_list(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Captures with made-up fetch times, and a dated list made from the hosts by md5:
    hosts are denied, some are removed later, some get an allowed path; whole domains of
    the last two labels and of the last are denied later, some URLs' whole paths early."""
    pages = read_table(spark, sf_dir, "pages")
    captures = pages.select("page_id", "url", (F.lit(FETCH_START) + (F.col("page_id") * FETCH_STEP) % FETCH_SPAN).alias("fetched_at"))
    hosts = pages.select(urlfilter.url_host(F.col("url")).alias("host")).where("host <> ''").distinct().withColumn("h", F.md5("host"))
    day = lambda at: F.lit(FETCH_START) + (F.ascii(F.substring("h", at, 1)) % 10) * 86_400
    row = lambda key, action, at, keep: hosts.where(keep).select(key.alias("list_key"), F.lit(action).alias("action"), at.alias("at"))
    domain = F.concat(F.lit("d:"), F.col("host"))
    entries = row(domain, "deny", day(1), F.substring("h", 2, 1) < "a")
    entries = entries.unionByName(row(domain, "remove", day(1) + 5 * 86_400, F.substring("h", 3, 1) < "8"))
    entries = entries.unionByName(row(F.concat(F.lit("p:"), F.col("host"), F.lit("/en")), "allow", day(4), F.substring("h", 5, 1) < "8"))
    last = lambda n, days, keep: row(F.concat(F.lit("d:"), F.substring_index("host", ".", -n)), "deny", F.lit(FETCH_START + days * 86_400), keep)
    entries = entries.unionByName(last(2, 15, F.substring("h", 6, 1) < "4")).unionByName(last(1, 18, F.substring("h", 7, 2) < "04"))
    steps = F.array_join(F.filter(F.split(urlfilter.url_path(F.col("url")), "/"), lambda s: s != ""), "/")
    paths = pages.select(urlfilter.url_host(F.col("url")).alias("host"), steps.alias("steps")).where("host <> '' and steps <> ''").distinct()
    key = F.concat(F.lit("p:"), "host", F.lit("/"), "steps")
    paths = paths.select(key.alias("list_key"), F.lit("deny").alias("action"), F.lit(FETCH_START + 2 * 86_400).alias("at")).where(F.md5("list_key") < "1")
    return captures, entries.unionByName(paths)


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.filter_captures(*captures_and_list(spark, sf_dir))


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from repnn import _tokenizer_assets

    return tokencount.count_tokens(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    model = puquality.fit_quality(docs, read_table(spark, sf_dir, "labels"))
    return puquality.score_quality(docs, model).select("doc_id", F.coalesce(crc_fold(F.col("doc_id")) == 1, F.lit(False)).alias("held_out"), "score", "predicted")


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    found = langmix.identify(docs, langmix.fit_language_model(docs))
    return found.select("doc_id", F.coalesce(crc_fold(F.col("doc_id")) == 1, F.lit(False)).alias("held_out"), "lang_pred", "score")


QUERIES = {
    f.__name__: f
    for f in (
        op1_secret_spans, op2_length_buckets, op3_top_k, op4_near_duplicates, op5_contamination,
        op6_warc_round_trip, op7_url_filter, op8_token_counts, op9_quality, op10_language,
    )
}


def _sql_text(value: str) -> str:
    return "'" + value.replace("'", "''") + "'"


def _spans_sql(source: str, pattern: str, kind: str) -> str:
    """Spans (rid, kind, start, stop, found) of one pattern over ``source`` (rid, body)."""
    p = _sql_text(pattern)
    return f"""
      select rid, {secrets.KINDS.index(kind)} as kind, found, value,
             (sum(length(piece) + length(found)) over (partition by rid order by i) - length(found))::bigint as start,
             (sum(length(piece) + length(found)) over (partition by rid order by i))::bigint as stop
      from (select rid, unnest(range(1, len(m) + 1)) as i, unnest(m) as found, unnest(g) as value, unnest(s[1:len(m)]) as piece
            from (select rid, regexp_extract_all(body, {p}) as m, {f"regexp_extract_all(body, {p}, 2)" if kind == "assign" else f"regexp_extract_all(body, {p})"} as g,
                         string_split_regex(body, {p}) as s from {source}))"""


def _secrets_sql() -> str:
    names = f"[{', '.join(map(_sql_text, secrets.KINDS))}]"
    number = secrets.KINDS.index
    base = " union all ".join(f"select rid, kind, start, stop from ({_spans_sql('t', p, k)}) {'where length(value) >= 6' if k == 'assign' else ''}" for k, p in secrets.BASE.items())
    weak = " union all ".join(f"select rid, kind, start, stop from ({_spans_sql('t', p, k)})" for k, p in secrets.WEAK.items())
    mates = " or ".join(f"(w.kind = {number(k)} and b.kind in ({', '.join(str(number(p)) for p in v)}))" for k, v in secrets.PARTNERS.items())
    listing = lambda t: f"coalesce((select string_agg({names}[kind + 1] || ':' || start || ':' || stop, ',' order by start, kind, stop) from {t} x where x.rid = d.rid), '')"
    near = lambda w, start, stop: f"({start} <= {w}.stop + {secrets.GAP} and {stop} >= {w}.start - {secrets.GAP} and ({start} >= {w}.stop or {stop} <= {w}.start))"
    count = lambda k: f"(select count(*) from b where b.rid = d.rid and b.kind = {number(k)}) as n_{k}"
    return f"""
    with d as (select row_number() over () as rid, doc_id, coalesce(text, '') as body from documents),
    t as (select rid, body from d where regexp_matches(body, {_sql_text('|'.join(secrets.BASE.values()))}) or (regexp_matches(body, {_sql_text(secrets.WEAK["id"])}) and regexp_matches(body, {_sql_text(secrets.WEAK["key"])}))),
    b as ({base}),
    w as (select * from ({weak}) w where not exists (select 1 from b where b.rid = w.rid and b.start < w.stop and w.start < b.stop)),
    pair as (select i.rid, i.start as i_start, i.stop as i_stop, k.start as k_start, k.stop as k_stop from w i join w k on i.rid = k.rid and i.kind = {number("id")} and k.kind = {number("key")} and {near("i", "k.start", "k.stop")}),
    linked as (select * from w where exists (select 1 from b where b.rid = w.rid and ({mates}) and b.start <= w.stop + {secrets.GAP} and b.stop >= w.start - {secrets.GAP})
               union select rid, {number("id")}, i_start, i_stop from pair union select rid, {number("key")}, k_start, k_stop from pair
               union select * from w where kind = {number("endpoint")} and exists (select 1 from pair p where p.rid = w.rid and {near("w", "p.i_start", "p.i_stop")} and {near("w", "p.k_start", "p.k_stop")})),
    a as (select * from b union all select * from linked)
    select doc_id, {', '.join(map(count, secrets.BASE))}, sha256({listing('b')}) as base_sha256, {listing('a')} as spans from d"""


PACKING_SQL = f"""
    with recursive s as (select doc_id, coalesce(len(regexp_extract_all(text, '{packing.WORD}')), 0)::bigint as n_tokens from documents),
    h as (select n_tokens as l, count(*) as n from s group by 1),
    c as (select row_number() over (order by l) as j, l, sum(n) over (order by l)::bigint as rows, sum(n * l) over (order by l)::bigint as toks from h),
    z as (select j, l, rows, toks from c union all select 0, 0, 0, 0),
    f(k, j, cost, bounds) as (
        select 0, 0::bigint, 0::bigint, []::bigint[]
        union all
        select k, j, cost, bounds from (
            select f.k + 1 as k, b.j as j, min(f.cost + b.l * (b.rows - a.rows) - (b.toks - a.toks)) as cost,
                   arg_min(f.bounds || [b.l], (f.cost + b.l * (b.rows - a.rows) - (b.toks - a.toks)) * 10000000 + a.j) as bounds
            from f join z a on a.j = f.j join c b on b.j > a.j
            where f.k < (select least({packing.BUCKETS}, count(*)) from h)
            group by f.k + 1, b.j)
    ),
    best as (select bounds from f where k = (select least({packing.BUCKETS}, count(*)) from h) and j = (select count(*) from h)),
    p as (select doc_id, n_tokens, len(list_filter((select bounds from best), lambda b: b < n_tokens)) + 1 as bucket_id from s),
    q as (select *, (select bounds from best)[bucket_id] as bucket_cap,
                 row_number() over (partition by bucket_id order by md5(coalesce(doc_id::varchar, '')), doc_id) - 1 as place from p),
    r as (select *, greatest({packing.TOKEN_BUDGET} // greatest(bucket_cap, 1), 1) as per from q)
    select doc_id, n_tokens, bucket_id::bigint as bucket_id, bucket_cap, (place // per)::bigint as batch_id, (place % per)::bigint as slot from r"""

TOP_K_SQL = """
    with v as (select vec_id, list_transform(embedding, lambda x: floor(1024 * x::double)) as v from embeddings
               where embedding is not null and vec_id is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x))) = 0),
    s as (select q.vec_id as query_id, c.vec_id as vec_id, list_inner_product(q.v, c.v)::bigint as score from v q join v c on q.vec_id % 100 = 0 and q.vec_id <> c.vec_id),
    r as (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s)
    select query_id, rank::integer as rank, vec_id, score from r where rank <= 10"""

NEAR_DUPLICATES_SQL = r"""
    with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
    g as (select distinct doc_id, unnest(case when len(w) = 0 then [] when len(w) = 1 then [w[1]] else list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1]) end) as s from w),
    n as (select doc_id, count(*) as n from g group by 1),
    e as (select x.doc_id as a, y.doc_id as b from g x join g y on x.s = y.s and x.doc_id < y.doc_id join n p on p.doc_id = x.doc_id join n q on q.doc_id = y.doc_id
          where p.n * 100 >= q.n * 80 and q.n * 100 >= p.n * 80
          group by 1, 2, p.n, q.n having 100 * count(*) >= 80 * (p.n + q.n - count(*))),
    both_ways as (select a, b from e union select b, a from e),
    reach(id, to_id) as (select a, b from both_ways union select r.id, k.b from reach r join both_ways k on k.a = r.to_id),
    c as (select id, min(to_id) as low from reach group by 1)
    select w.doc_id, coalesce(n.n, 0)::bigint as n_shingles, least(w.doc_id, coalesce(c.low, w.doc_id)) as component_id, w.doc_id <= coalesce(c.low, w.doc_id) as kept
    from w left join n using (doc_id) left join c on c.id = w.doc_id"""

_WORDS_SQL = r"list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '')"

CONTAMINATION_SQL = f"""
    with d as (select doc_id, {_WORDS_SQL} as w from documents),
    t as (select item_id, {_WORDS_SQL} as w from benchmark),
    win as (select distinct item_id, w[i:i + {decontam.WINDOW - 1}] as g from (select item_id, w, unnest(range(1, greatest(len(w) - {decontam.WINDOW - 1}, 1) + 1)) as i from t where len(w) > 0)),
    sizes as (select distinct len(g) as n from win),
    spot as (select doc_id, n, i, w[i:i + n - 1] as g from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) as i from d, sizes where len(w) >= n)),
    hit as (select spot.doc_id, spot.i, spot.n, win.item_id from spot join win on win.g = spot.g),
    pos as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(i, i + n)) as p from (select distinct doc_id, i, n from hit)) group by 1),
    items as (select doc_id, list_sort(list(distinct item_id::varchar)) as items from hit group by 1)
    select d.doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(len(items), 0)::bigint as n_items,
           sha256(coalesce(array_to_string(items, ','), '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
    from d left join pos using (doc_id) left join items using (doc_id)"""

PROXIMITY_SQL = f"""
    with d as (select doc_id, {_WORDS_SQL} as w from documents),
    t as (select item_id, {_WORDS_SQL} as w from benchmark),
    win as (select row_number() over () as win_id, item_id, g from (select distinct item_id, w[i:i + {decontam.WINDOW - 1}] as g from (select item_id, w, unnest(range(1, greatest(len(w) - {decontam.WINDOW - 1}, 1) + 1)) as i from t where len(w) > 0))),
    word as (select doc_id, unnest(w) as term, unnest(range(1, len(w) + 1)) as i from d),
    cnt as (select term, count(*) as n from word group by 1),
    own as (select distinct win_id, item_id, term from (select win_id, item_id, unnest(g) as term from win)),
    ranked as (select own.*, row_number() over (partition by win_id order by coalesce(n, 0), term) as nth from own left join cnt using (term)),
    sets as (select distinct item_id, terms from (select win_id, item_id, list(term order by term) as terms from ranked where nth <= 3 group by 1, 2)),
    near as (select distinct word.doc_id, s.item_id from word join (select item_id, terms, unnest(terms) as term from sets) s on s.term = word.term
             join d on d.doc_id = word.doc_id where list_has_all(d.w[word.i:word.i + 19], s.terms)),
    items as (select doc_id, list_sort(list(distinct item_id::varchar)) as items from near group by 1)
    select d.doc_id, coalesce(len(items), 0)::bigint as n_near, coalesce(array_to_string(items, ','), '') as near_items from d left join items using (doc_id)"""

WARC_SQL = f"""
    with p as (select page_id, coalesce(html, '') as body from pages),
    l as (select *, max(page_id) over (partition by body) as last from p)
    select page_id, strlen(body)::bigint as payload_bytes, {warc.base32_sql("sha1(body)")} as payload_digest,
           case when last is null or page_id = last then 'response' else 'revisit' end as record_type,
           case when page_id is null or page_id <> last then last end as refers_to from l"""

_DAY = 86_400


def _url_sql() -> str:
    host = "lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)', 1))"
    path = "regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)', 1)"
    day = lambda i: f"{FETCH_START} + (ascii(substr(h, {i}, 1)) % 10) * {_DAY}"
    return f"""
    with cap as (select page_id, url, {FETCH_START} + (page_id * {FETCH_STEP}) % {FETCH_SPAN} as fetched_at, {host} as host,
                        array_to_string(list_filter(string_split({path}, '/'), lambda s: s <> ''), '/') as steps from pages),
    hosts as (select host, md5(host) as h from (select distinct host from cap where host <> '')),
    e as (select 'd:' || host as k, 3 as s, {day(1)} as since from hosts where substr(h, 2, 1) < 'a'
          union select 'd:' || host, 1, {day(1)} + 5 * {_DAY} from hosts where substr(h, 3, 1) < '8'
          union select 'p:' || host || '/en', 2, {day(4)} from hosts where substr(h, 5, 1) < '8'
          union select 'd:' || array_to_string(string_split(host, '.')[-2:], '.'), 3, {FETCH_START} + 15 * {_DAY} from hosts where substr(h, 6, 1) < '4'
          union select 'd:' || string_split(host, '.')[-1], 3, {FETCH_START} + 18 * {_DAY} from hosts where substr(h, 7, 2) < '04'
          union select 'p:' || host || '/' || steps, 3, {FETCH_START} + 2 * {_DAY} from cap where host <> '' and steps <> '' and md5('p:' || host || '/' || steps) < '1'),
    o as (select k, since, max(s) as s from e group by 1, 2),
    v as (select k, s, since as lo, lead(since) over (partition by k order by since) as hi from o),
    m as (select cap.page_id, cap.url, fetched_at, v.k, v.s from cap join v on v.s > 1 and lo <= fetched_at and (hi is null or fetched_at < hi)
          and ((v.k[1:2] = 'd:' and (host = v.k[3:] or ends_with(host, '.' || v.k[3:]))) or
               (v.k[1:2] = 'p:' and starts_with('p:' || host || '/' || steps || '/', v.k || '/')))),
    r as (select *, row_number() over (partition by page_id order by length(k) desc, s desc, k desc) as n from m)
    select cap.page_id, cap.url, cap.fetched_at, case r.s when 3 then 'deny' when 2 then 'allow' else 'keep' end as verdict, r.k as rule
    from cap left join r on r.page_id = cap.page_id and r.n = 1"""


ORACLES = {
    "op1_secret_spans": _secrets_sql(),
    "op2_length_buckets": PACKING_SQL,
    "op3_top_k": TOP_K_SQL,
    "op4_near_duplicates": NEAR_DUPLICATES_SQL,
    "op5_contamination": f"select c.*, n_near, near_items from ({CONTAMINATION_SQL}) c join ({PROXIMITY_SQL}) p using (doc_id)",
    "op6_warc_round_trip": WARC_SQL,
    "op7_url_filter": _url_sql(),
}
