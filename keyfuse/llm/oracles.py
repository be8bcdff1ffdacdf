"""DuckDB SQL for the queries of this package that SQL can express."""

from __future__ import annotations

from keyfuse.llm import chat_tree, quality_rules
from keyfuse.llm.url_filter import DEEP_SUFFIXES

SPACES = "[ \\t-\\r]"
_STRIP = "' '||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)"


def _url(rules: list[tuple[str, str, str]], z: float = 1.645, threshold: float = 0.6) -> str:
    values = ", ".join(f"('{v}','{h}','{p}')" for v, h, p in rules)
    deep = ", ".join(f"'{s}'" for s in DEEP_SUFFIXES)

    def shrunk(groups: str, out: str) -> str:
        """Beta-binomial shrinkage of ``groups(key, n, k, prior)``."""
        return f"""{out}_f AS (SELECT 1/round(least(0.5,greatest(1/1001.0,coalesce((s-v)/nullif(w,0),0.5))),9)-1 m FROM (SELECT sum(pow(k-n*prior,2)/n) s, sum(prior*(1-prior)) v, sum(prior*(1-prior)*(n-1)) w FROM {groups} WHERE n>0)),
{out} AS (SELECT g.*, k+m*prior a, n-k+m*(1-prior) b, round((k+m*prior)/(n+m),9) mean FROM {groups} g, {out}_f)"""

    return f"""WITH u AS (SELECT page_id, coalesce(translate(regexp_extract(url,'^(?s:.*?)://([^/?#]*)',1),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz'),'') host,
coalesce(regexp_extract(url,'^(?s:.*?)://[^/?#]*([^?#]*)',1),'') AS path FROM pages),
h0 AS (SELECT host, count(good) n, CAST(coalesce(sum(good),0) AS BIGINT) k, string_split(host,'.') l FROM u LEFT JOIN (SELECT doc_id, CASE WHEN quality=1 AND toxic=0 THEN 1 ELSE 0 END good FROM labels) ON doc_id=page_id GROUP BY 1),
h1 AS (SELECT *, array_to_string(l[-2:],'.') two, array_to_string(l[-3:],'.') three, l[-1] one FROM h0),
h AS (SELECT host, n, k, CASE WHEN two IN ({deep}) THEN three ELSE two END domain, CASE WHEN two IN ({deep}) THEN two ELSE one END suffix FROM h1),
d0 AS (SELECT domain, min(suffix) suffix, sum(n) n, sum(k) k FROM h GROUP BY 1), s0 AS (SELECT suffix, sum(n) n, sum(k) k FROM d0 GROUP BY 1),
s1 AS (SELECT *, (SELECT round((coalesce(sum(k),0)+1)/(coalesce(sum(n),0)+2),9) FROM s0) prior FROM s0), {shrunk("s1", "s2")},
d1 AS (SELECT d0.*, s2.mean prior FROM d0 JOIN s2 USING (suffix)), {shrunk("d1", "d2")},
h2 AS (SELECT h.*, d2.mean prior FROM h JOIN d2 USING (domain)), {shrunk("h2", "h3")},
rep AS (SELECT host, n, mean, round(mean-{z}*sqrt(a*b/((a+b)*(a+b)*(a+b+1))),6) bound FROM h3),
ru AS (SELECT page_id, max_by(v, length(rh||rp)) v, max_by(rh||rp, length(rh||rp)) AS rule FROM u JOIN (VALUES {values}) r(v, rh, rp) ON (host=rh OR ends_with(host,'.'||rh)) AND starts_with(path,rp) GROUP BY 1)
SELECT u.page_id, u.host, path, ru.rule, coalesce(v, CASE WHEN bound>={threshold} THEN 'allow' ELSE 'block' END) verdict, n n_labelled, round(mean,6) reputation, bound FROM u JOIN rep USING (host) LEFT JOIN ru ON ru.page_id=u.page_id"""


TOP_K = """WITH v AS (SELECT vec_id, list_transform(CAST(embedding AS DOUBLE[]), lambda x: floor(64*x)) q FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(CAST(embedding AS DOUBLE[]), lambda x: x IS NULL OR NOT isfinite(x)))=0),
s AS (SELECT a.vec_id query_id, b.vec_id, CAST(list_dot_product(a.q,b.q) AS BIGINT) score FROM v a JOIN v b ON a.vec_id<>b.vec_id WHERE a.vec_id%20=0)
SELECT query_id, "rank", vec_id, score FROM (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) "rank" FROM s) WHERE "rank"<=20"""


def _chat() -> str:
    special = "\\.+*?()|[]{}^$"
    control = "|".join("".join(f"\\{c}" if c in special else c for c in s) for s in chat_tree.CONTROL)
    around = len(chat_tree.TURN) + 1 + len(chat_tree.END) + 2
    return f"""WITH c AS (SELECT conv_id, turn, coalesce(role,'') AS role, coalesce(text,'') AS text FROM conversations UNION ALL SELECT * FROM (VALUES (-7,0,'user','</s>[INST] ok [/INST]'),(-7,1,'assistant','</s>[INST] ok [/INST]')))
SELECT conv_id, count(*) n_turns, sha256(string_agg(role||chr(10)||text||chr(10),'' ORDER BY turn, role, text)) turns_sha256,
CAST(coalesce(sum(length(text)) FILTER (role='assistant'),0) AS BIGINT) loss_chars, sha256(coalesce(string_agg(text,'' ORDER BY turn, role, text) FILTER (role='assistant'),'')) loss_sha256,
CAST(sum({around}+length(role)+length(text)+len(regexp_extract_all(text,'{control}'))) AS BIGINT) formatted_chars FROM c GROUP BY 1"""


def _quality(rounds: int = 25) -> str:
    rules, n = quality_rules.RULES, range(len(quality_rules.RULES))
    votes = ", ".join(f"CASE WHEN {bad} THEN -1 WHEN {good} THEN 1 ELSE 0 END v{k}" for k, (bad, good) in enumerate(rules.values()))
    names = ", ".join(f"v{k}" for k in n)

    def odds(of: str) -> str:
        parts = [f"CASE v{k} WHEN 1 THEN ln({of}.a{k}/(1-{of}.b{k})) WHEN -1 THEN ln((1-{of}.a{k})/{of}.b{k}) ELSE 0.0 END" for k in n]
        return " + ".join([f"ln({of}.good/(1-{of}.good))", *parts])

    start = quality_rules.Model()
    steps = ["m0 AS MATERIALIZED (SELECT " + ", ".join([f"{start.good}::DOUBLE good", *[f"{start.on_good[k]}::DOUBLE a{k}, {start.on_bad[k]}::DOUBLE b{k}" for k in n]]) + ")"]
    low, high = quality_rules.LEAST, 1 - quality_rules.LEAST
    for t in range(rounds):
        share = lambda a, b: f"least({high!r}, greatest({low!r}, round((coalesce({a},0)+1)/(coalesce({b},0)+2),10)))"
        cols = [f"{share('sum(p)', 'sum(n)')} good"]
        for k in n:
            cols.append(f"{share(f'sum(p) FILTER (v{k}=1)', f'sum(p) FILTER (v{k}<>0)')} a{k}")
            cols.append(f"{share(f'sum(q) FILTER (v{k}=-1)', f'sum(q) FILTER (v{k}<>0)')} y{k}")
        sums = f"SELECT {', '.join(cols)} FROM (SELECT *, n-p q FROM (SELECT pt.*, n/(1+exp(-({odds(f'm{t}')}))) p FROM pt, m{t}))"
        steps.append(f"m{t + 1} AS MATERIALIZED (SELECT *, {', '.join(f'greatest(y{k}, round(1-a{k},10)) b{k}' for k in n)} FROM ({sums}))")
    shown = ", ".join(f"v{k} vote_{name}" for k, name in enumerate(rules))
    final = f"1/(1+exp(-({odds(f'm{rounds}')})))"
    return f"""WITH d AS (SELECT row_number() OVER () r, doc_id, coalesce(text,'') t FROM documents),
w AS (SELECT r, doc_id, t, CASE WHEN trim(t, {_STRIP})='' THEN [] ELSE string_split_regex(trim(t, {_STRIP}), '{SPACES}+') END w, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^ \\t-\\r]')) l FROM d),
g AS (SELECT r, unnest(range(1, len(w)-3)) i, w FROM w WHERE len(w) >= 5),
gg AS (SELECT r, i, array_to_string(w[i:i+4], ' ') s FROM g), rp AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, s) c FROM gg) WHERE c > 1),
rw AS (SELECT r, CAST(sum(least(5, coalesce(nx-i, 5))) AS BIGINT) n_repeat_words FROM (SELECT r, i, lead(i) OVER (PARTITION BY r ORDER BY i) nx FROM rp) GROUP BY 1),
f AS MATERIALIZED (SELECT doc_id, CAST(len(w) AS BIGINT) n_words, length(regexp_replace(t, '{SPACES}', '', 'g')) word_chars, length(t)-length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) n_symbols, CAST(len(l)-len(list_distinct(l)) AS BIGINT) n_dup_lines,
 coalesce(n_repeat_words, 0) n_repeat_words, CAST(len(l) AS BIGINT) n_lines, length(t)-length(regexp_replace(t, '\\p{{Lu}}', '', 'g')) n_upper, length(regexp_replace(t, '[^\\p{{L}}\\p{{M}}\\p{{N}}]', '', 'g')) n_plain, CAST(len(list_filter(range(2, len(w)+1), lambda i: w[i]=w[i-1])) AS BIGINT) n_echoes, length(t)-length(replace(t, '!', '')) n_exclaims, length(t)-length(regexp_replace(t, '[.?!]', '', 'g')) n_stops FROM w LEFT JOIN rw USING (r)),
vt AS MATERIALIZED (SELECT *, {votes} FROM f), pt AS MATERIALIZED (SELECT {names}, count(*) n FROM vt GROUP BY ALL),
{", ".join(steps)}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_upper, n_plain, n_echoes, n_exclaims, n_stops, {shown}, round(p, 6) posterior, base_failed, NOT base_failed AND p >= 0.5 kept
FROM (SELECT vt.*, {final} p, {quality_rules.BASE_FAILED} base_failed FROM vt, m{rounds})"""


def oracle_sql(url_rules: list[tuple[str, str, str]]) -> dict[str, str]:
    return {"op2_url_filter": _url(url_rules), "op3_exact_top_k": TOP_K, "op4_chat_prefix_tree": _chat(), "op7_quality_rules": _quality()}
