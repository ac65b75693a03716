"""One query per text operator, with production parameters, over its whole table."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, disclosure, mixing, packing, perplexity, setjoin, sharding, urlfilter, warc, wordpiece


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from slimgraph import _tokenizer_assets

    return packing.digest(packing.pack_documents(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json")))


def op2_perplexity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return perplexity.digest(perplexity.judge_quality(table(spark, sf_dir, "documents"), count_once=True))


def op3_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return setjoin.jaccard_components(table(spark, sf_dir, "documents"))


def op4_wordpiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    from slimgraph import _tokenizer_assets

    return wordpiece.count_pieces(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op7_disclosure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return disclosure.digest(disclosure.remove_personal_data(table(spark, sf_dir, "documents")))


def op8_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.nearest(table(spark, sf_dir, "embeddings"))


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.digest(warc.round_trip(table(spark, sf_dir, "pages")))


#: Fixed values of the contract.
URL_RULES = [("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/")]


def op6_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urlfilter.judge_urls(table(spark, sf_dir, "pages"), URL_RULES)


#: Target weights by level; names that are not listed weigh 1.
MIX_WEIGHTS = {"domain": {"d0": 5, "d1": 3, "d2": 2}, "language": {"en": 5, "de": 2, "fr": 2, "es": 1}, "source": {"src0": 3}}
MIX_FRACTION = 0.6


def source_domain() -> Column:
    """Sources are grouped into three domains by the number in their name."""
    return F.concat(F.lit("d"), F.coalesce(F.pmod(F.regexp_extract("source", "([0-9]+)$", 1).try_cast("int"), F.lit(3)), F.lit(0)).cast("string"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(table(spark, sf_dir, "documents"), fraction=MIX_FRACTION, weights=MIX_WEIGHTS, max_epochs=2, domain=source_domain())


def op10_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.digest(sharding.shard_documents(table(spark, sf_dir, "documents")))


def queries():
    return {
        "op1_packing": op1_packing, "op2_perplexity": op2_perplexity, "op3_jaccard": op3_jaccard, "op4_wordpiece": op4_wordpiece, "op5_warc": op5_warc, "op7_disclosure": op7_disclosure, "op8_neighbours": op8_neighbours, "op6_url_filter": op6_url_filter, "op9_mixing": op9_mixing, "op10_sharding": op10_sharding,
    }


_WORDS = r"regexp_extract_all(coalesce({0}, ''), '[^\x20\x09-\x0D]+')"

OP3_SQL = f"""
with recursive w as (
    select doc_id, {_WORDS.format("translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')")} as w from documents),
s as (select distinct doc_id, list_slice(w, i, least(i + 3, len(w))) as g from (select doc_id, w, unnest(range(1, greatest(len(w) - 3, 1) + 1)) as i from w where len(w) > 0)),
n as (select doc_id, count(*) as n from s group by 1),
pairs as (select x.doc_id as a, y.doc_id as b, count(*) as shared from s x join s y on x.g = y.g and x.doc_id < y.doc_id group by 1, 2),
near as (select a, b from pairs join n na on na.doc_id = a join n nb on nb.doc_id = b where 100 * shared >= 85 * (na.n + nb.n - shared)),
arcs as (select a, b from near union select b, a from near),
reach(a, b) as (select doc_id, doc_id from w union select r.a, e.b from reach r join arcs e on e.a = r.b)
select w.doc_id, coalesce(n.n, 0) as n_shingles, c.component_id from w left join n on n.doc_id = w.doc_id
join (select a, min(b) as component_id from reach group by 1) c on c.a = w.doc_id
"""

_HOST = r"translate(regexp_extract({0}, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PATH = r"regexp_extract({0}, '(?s)^.*?://[^/?#]*([^?#]*)', 1)"
_QUERY = r"regexp_extract({0}, '(?s)^.*?://[^?#]*(\?[^#]*)', 1)"


def _op6_sql() -> str:
    rules = ", ".join(f"('{a}', '{h}', '{p}', '{h + p}')" for a, h, p in URL_RULES)
    node = lambda u: f"{_HOST.format(u)} || {_PATH.format(u)} || {_QUERY.format(u)}"
    tags = " union ".join(f"select url, regexp_extract(html, '{p.replace(chr(39), chr(39) * 2)}', 1) as t from pages" for p in (urlfilter._REFRESH, urlfilter._CANONICAL, urlfilter._CANONICAL_LAST))
    fit = "select {0}, rule, action, row_number() over (partition by {0} order by length(rule) desc, length(rh) desc) as k from {1} join rules on (host = rh or ends_with(host, '.' || rh)) and starts_with(path, rp)"
    return f"""
with recursive rules(action, rh, rp, rule) as (values {rules}),
p as (select page_id, coalesce({_HOST.format("url")}, '') as host, coalesce({_PATH.format("url")}, '') as path, case when coalesce({_HOST.format("url")}, '') <> '' then {node("url")} end as node from pages),
links as (select url, case when starts_with(t, '//') then 'x:' || t when starts_with(t, '/') then 'x://' || {_HOST.format("url")} || t else t end as t from ({tags}) where t <> ''),
edges as (select distinct {node("url")} as a, {node("t")} as b from links where {_HOST.format("url")} <> '' and {_HOST.format("t")} <> ''),
arcs as (select a, b from edges union select b, a from edges),
reach(a, b) as (select a, a from arcs union select r.a, e.b from reach r join arcs e on e.a = r.b),
nodes as (select distinct a as node, regexp_extract(a, '(?s)^([^/?#]*)', 1) as host, regexp_extract(a, '(?s)^[^/?#]*([^?#]*)', 1) as path from arcs),
struck as (select node from ({fit.format("node", "nodes")}) where k = 1 and action = 'block'),
far as (select distinct reach.a as node from reach join struck on struck.node = reach.b),
own as (select distinct host, path, rule, action from (select host, path, rule, action, row_number() over (partition by host, path order by length(rule) desc, length(rh) desc) as k
    from (select distinct host, path from p) join rules on (host = rh or ends_with(host, '.' || rh)) and starts_with(path, rp)) where k = 1)
select p.page_id, p.host, p.path, own.rule, coalesce(own.action, case when far.node is not null then 'block' else 'allow' end) as verdict, far.node is not null as component_blocked
from p left join own on own.host = p.host and own.path = p.path left join far on far.node = p.node
"""


def _op9_sql() -> str:
    weight = lambda level: "case " + level + " " + " ".join(f"when '{k}' then {v}" for k, v in MIX_WEIGHTS[level].items()) + " else 1 end"
    parts, above, path = [], None, []
    for name in mixing.LEVELS:
        up, path = list(path), [*path, name]
        cols, over = ", ".join(path), f"partition by {', '.join(up)}" if up else ""
        budget = "(select floor(sum(n_tokens) * {})::bigint from t)".format(MIX_FRACTION) if above is None else "budget"
        source = f"(select {cols}, sum(n_tokens) * 2 as capacity, {weight(name)} as weight from t group by {cols})" + (f" join {above} using ({', '.join(up)})" if above else "")
        parts += [
            f"{name}_0 as (select {cols}, capacity, weight, {budget} as budget from {source})",
            f"""{name}_1 as (select *, greatest(0, budget - coalesce(sum(capacity) over (w rows between unbounded preceding and 1 preceding), 0))::double / sum(weight) over (w rows between current row and unbounded following) as rate
                from {name}_0 window w as ({over} order by capacity::double / weight, {name}))""",
            f"""{name}_2 as (select {cols}, (case when capacity <= rate * weight then capacity else floor(arg_min(case when capacity > rate * weight then rate end, capacity::double / weight) filter (where capacity > rate * weight) over ({over}) * weight) end)::bigint as budget from {name}_1)""",
        ]
        above = f"{name}_2"
    leaf = ", ".join(mixing.LEVELS)
    return f"""
with t as (select doc_id, 'd' || coalesce(try_cast(nullif(regexp_extract(source, '([0-9]+)$', 1), '') as int) % 3, 0) as domain, coalesce(lang, 'none') as language, coalesce(source, 'none') as source,
    len({_WORDS.format("text")}) + 1 as n_tokens from documents),
{", ".join(parts)},
leaves as (select {leaf}, sum(n_tokens)::bigint as tokens, any_value(budget) as quota from t join {above} using ({leaf}) group by {leaf}),
k as (select t.*, quota, quota // tokens as full_epochs, quota - (quota // tokens) * tokens as rest, md5('{mixing.SEED}|' || (quota // tokens) || '|' || coalesce(doc_id::varchar, '')) as h from t join leaves using ({leaf}))
select doc_id, {leaf}, n_tokens, quota, full_epochs,
    full_epochs * n_tokens + greatest(0, least(n_tokens, rest - coalesce(sum(n_tokens) over (partition by {leaf} order by h, doc_id, n_tokens rows between unbounded preceding and 1 preceding), 0)))::bigint as taken_tokens
from k
"""


def oracle_sql():
    """SQL for the operators that it can express; tests hold the others against brute force."""
    return {"op3_jaccard": OP3_SQL, "op6_url_filter": _op6_sql(), "op9_mixing": _op9_sql()}
