"""The registered queries as DuckDB SQL, formulated independently of the engine: tokens are rows, gluing is a running sum of group starts, models are minima by position."""

from __future__ import annotations

ORACLES: dict[str, str] = {}

NUMBER = "([1-9]|1[0-9]|2[0-5])"
PREFIXES = "('st','sm','ec','la','me','pr','standard','small','economy','large','medium','promo')"
SERIES = {"standard": "st", "small": "sm", "economy": "ec", "large": "la", "medium": "me", "promo": "pr"}

_TITLE = """CASE WHEN v<=3 THEN b||' '||code||ed||' '||p_name WHEN v<=5 THEN 'NEW! '||p_name||' '||t2||'-'||g||ed||' '||b
 WHEN v<=7 THEN b||' '||p_size||'mm '||t2||' '||g||ed WHEN v<=9 THEN replace(b,'Brand','Brnd')||' '||code||ed WHEN v=10 THEN b||' '||code||'bk'||ed||' '||p_name
 WHEN v=11 THEN b||' '||code||' bk'||ed WHEN v<=13 THEN b||' '||lower(p_type)||' x'||g||ed WHEN v=14 THEN b||' '||code||ed||' with 16gb card'
 WHEN v<=16 THEN b||' usb3 '||code||ed WHEN v=17 THEN b||' '||(100000+pk)||ed WHEN v=18 THEN b||' '||p_name ELSE code||ed||' '||p_name END"""


def listings(base: str, spec_id: str, source: str, extra: str = "") -> str:
    """CTEs up to ``lp``; ``base`` gives pk, slot and the part's columns."""
    return f"""b0 AS ({base}),
b1 AS (SELECT *, p_brand b, lower(substr(p_type,1,2)) t2, pk//25 g, (7*pk+13*slot)%20 v, (31*pk+17*slot)%100 r FROM b0),
b2 AS (SELECT *, t2||g code, CASE WHEN g%7=0 THEN CASE p_size%3 WHEN 0 THEN ' mark ii' WHEN 1 THEN ' mark iii' ELSE ' mark iv' END ELSE '' END ed FROM b1),
lp AS (SELECT {spec_id} spec_id, {source} AS source, {_TITLE} title, lower(replace(b,'#',''))||'|'||code||'|'||trim(ed) entity, v{extra} FROM b2)"""


_PART = "p_partkey pk, p_name, p_brand, p_type, p_size"
LP = listings(
    f"SELECT {_PART}, s.slot FROM part, (SELECT unnest(range(4)) slot) s", "24*pk+slot",
    "CASE WHEN r<48 THEN 'src_00' WHEN r<75 THEN 'src_01' ELSE 'src_'||lpad(CAST(2+r%22 AS VARCHAR),2,'0') END",
)


def seller(below: int | None = None) -> str:
    where = f"WHERE l_partkey < {below}" if below else ""
    return listings(f"SELECT {_PART}, l.slot FROM (SELECT DISTINCT l_partkey, l_suppkey slot FROM lineitem {where}) l JOIN part ON p_partkey = l_partkey", "100000*pk+slot", "'seller_'||slot")


LS = seller()


def event(below: int | None = None) -> str:
    where = f" WHERE p_partkey < {below}" if below else ""
    return listings(
        f"SELECT {_PART}, e.user_id % 4 slot, e.event_id, e.user_id, e.ts FROM events e JOIN part ON p_partkey = CAST(json_extract_string(e.props,'$.k') AS BIGINT){where}",
        "event_id", "'user_'||user_id", ", ts",
    )


EV = event(100)

CLEAN = "trim(regexp_replace(replace(lower(title),'-',''),'[^\\p{L}\\p{N}]+',' ','g'))"


def resolve(off: str = "") -> str:
    """CTEs from ``lp`` to ``res``; ``off`` names a stage to leave out."""
    phrases = off != "use_phrase_alias"
    pair = f"coalesce(pt IN ('brand','brnd') AND regexp_full_match(tok,'{NUMBER}'),false)" if phrases else "false"
    head = f"coalesce(tok IN ('brand','brnd') AND regexp_full_match(nt,'{NUMBER}'),false)" if phrases else "false"
    glue = f"coalesce(lag(tok) OVER w IN {PREFIXES} OR (lag(tok) OVER w IS NOT NULL AND tok='bk'),false)" if off != "use_affixes" else "false"
    exception = "tok<>'usb3'" if off != "use_exceptions" else "true"
    measure = "NOT regexp_full_match(tok,'[0-9]+(mm|gb)')" if off != "use_measures" else "true"
    listed = "eqv.variant IS NOT NULL" if off != "use_model_list" else "false"
    rewritten = "model_raw"
    if off != "use_rewrites":
        for word, short in SERIES.items():
            rewritten = f"regexp_replace({rewritten},'^{word}x([0-9]+)','{short}\\1')"
        rewritten = f"regexp_replace({rewritten},'([0-9])bk$','\\1')"
    standard = "coalesce(q.standard, m.m1)" if off != "use_equivalences" else "m.m1"
    edition = "CASE WHEN sc.code IS NOT NULL THEN concat_ws('_', m2, edition) ELSE m2 END" if off != "use_editions" else "m2"
    return f"""eqv AS (SELECT lower(replace(p_brand,'#','')) brand, CAST(100000+p_partkey AS VARCHAR) variant, lower(substr(p_type,1,2))||(p_partkey//25) standard FROM part),
sens AS (SELECT DISTINCT lower(replace(p_brand,'#','')) brand, lower(substr(p_type,1,2))||(p_partkey//25) code FROM part WHERE (p_partkey//25)%7=0),
cl AS (SELECT *, {CLEAN} clean FROM lp),
tk AS (SELECT spec_id, unnest(range(1,len(a)+1)) pos, unnest(a) tok FROM (SELECT spec_id, list_filter(string_split(clean,' '), lambda x: x<>'') a FROM cl)),
ph AS (SELECT *, lag(tok) OVER w pt, lead(tok) OVER w nt FROM tk WINDOW w AS (PARTITION BY spec_id ORDER BY pos)),
al AS (SELECT spec_id, pos, CASE WHEN {head} THEN 'brand'||nt ELSE tok END tok FROM ph WHERE NOT {pair}),
br AS (SELECT spec_id, min_by(tok,pos) brand FROM al WHERE regexp_full_match(tok,'brand{NUMBER}') GROUP BY 1),
gs AS (SELECT al.*, brand, CASE WHEN {glue} THEN 0 ELSE 1 END st FROM al JOIN br USING (spec_id) WINDOW w AS (PARTITION BY spec_id ORDER BY pos)),
gg AS (SELECT spec_id, brand, grp, string_agg(tok,'' ORDER BY pos) tok FROM (SELECT *, sum(st) OVER (PARTITION BY spec_id ORDER BY pos) grp FROM gs) GROUP BY 1,2,3),
cand AS (SELECT gg.*, regexp_matches(tok,'\\p{{L}}') AND regexp_matches(tok,'\\p{{N}}') mixed, eqv.variant FROM gg LEFT JOIN eqv ON eqv.brand=gg.brand AND eqv.variant=gg.tok),
md AS (SELECT spec_id, min_by(tok,grp) model_raw FROM cand eqv WHERE tok<>brand AND ((mixed AND {exception} AND {measure}) OR (NOT mixed AND {listed})) GROUP BY 1),
m1 AS (SELECT spec_id, brand, model_raw, {rewritten} m1 FROM br LEFT JOIN md USING (spec_id)),
m2 AS (SELECT m.spec_id, m.brand, m.model_raw, m1, {standard} m2 FROM m1 m LEFT JOIN eqv q ON q.brand=m.brand AND q.variant=m.m1),
mk AS (SELECT spec_id, pos, 'mark'||CASE coalesce(nt2, substr(tok,5)) WHEN 'ii' THEN '2' WHEN 'iii' THEN '3' WHEN 'iv' THEN '4' ELSE coalesce(nt2, substr(tok,5)) END ed
  FROM (SELECT *, CASE WHEN tok='mark' THEN lead(tok) OVER (PARTITION BY spec_id ORDER BY pos) END nt2 FROM al) WHERE (tok='mark' AND nt2 IN ('ii','iii','iv','2','3','4')) OR tok IN ('markii','markiii','markiv','mark2','mark3','mark4')),
me AS (SELECT spec_id, min_by(ed,pos) edition FROM mk GROUP BY 1),
m3 AS (SELECT m2.*, {edition} model FROM m2 LEFT JOIN me USING (spec_id) LEFT JOIN sens sc ON sc.brand=m2.brand AND sc.code=m2.m2),
res AS (SELECT cl.*, m3.brand, m3.model_raw, m3.model, CASE WHEN m3.brand IS NOT NULL AND m3.model IS NOT NULL THEN m3.brand||'_'||m3.model END identity_key,
  m3.brand IS NOT NULL AND m3.model IS NOT NULL is_solved FROM cl LEFT JOIN m3 USING (spec_id))"""


SIMPLE = f"""cl AS (SELECT *, {CLEAN} clean FROM lp),
tk AS (SELECT spec_id, unnest(range(1,len(a)+1)) pos, unnest(a) tok FROM (SELECT spec_id, list_filter(string_split(clean,' '), lambda x: x<>'') a FROM cl)),
ph AS (SELECT *, lag(tok) OVER w pt, lead(tok) OVER w nt FROM tk WINDOW w AS (PARTITION BY spec_id ORDER BY pos)),
al AS (SELECT spec_id, pos, CASE WHEN coalesce(tok IN ('brand','brnd') AND regexp_full_match(nt,'{NUMBER}'),false) THEN 'brand'||nt ELSE tok END tok FROM ph
  WHERE NOT coalesce(pt IN ('brand','brnd') AND regexp_full_match(tok,'{NUMBER}'),false)),
br AS (SELECT spec_id, min_by(tok,pos) brand FROM al WHERE regexp_full_match(tok,'brand{NUMBER}') GROUP BY 1),
md AS (SELECT spec_id, min_by(tok,pos) model FROM al LEFT JOIN br USING (spec_id) WHERE tok<>coalesce(brand,'') AND regexp_matches(tok,'\\p{{L}}') AND regexp_matches(tok,'\\p{{N}}') GROUP BY 1),
res AS (SELECT cl.*, brand, model, brand||'_'||model identity_key, brand IS NOT NULL AND model IS NOT NULL is_solved FROM cl LEFT JOIN br USING (spec_id) LEFT JOIN md USING (spec_id))"""


def clusters(fallback: bool = True, title: str = "clean") -> str:
    """CTE ``cs`` over ``res``."""
    other = f"CASE WHEN clean<>'' THEN {title} END" if fallback else "NULL"
    return f"""ck AS (SELECT spec_id, CASE WHEN is_solved THEN 'key' ELSE 'title' END origin, CASE WHEN is_solved THEN identity_key ELSE {other} END k FROM res),
cs AS (SELECT * FROM (SELECT spec_id, min(spec_id) OVER w cluster_id, origin, count(*) OVER w n FROM ck WHERE k IS NOT NULL WINDOW w AS (PARTITION BY origin, k)) WHERE n > 1)"""


PAIRS = "pr AS (SELECT a.spec_id left_id, b.spec_id right_id FROM cs a JOIN cs b ON a.cluster_id=b.cluster_id AND a.spec_id<b.spec_id)"
TRUE = "tr AS (SELECT a.spec_id left_id, b.spec_id right_id FROM lp a JOIN lp b ON a.entity=b.entity AND a.spec_id<b.spec_id)"


def scores(counts: str, others: str = "") -> str:
    return f"""SELECT {others} tp, fp, fn, round(tp/nullif(tp+fp,0),6) AS "precision", round(tp/nullif(tp+fn,0),6) AS recall, round(2*tp/nullif(2*tp+fp+fn,0),6) AS f,
CAST(((200*tp+(2*tp+fp+fn)-1)//nullif(2*tp+fp+fn,0)) AS DOUBLE)/100 AS f_ceil2 FROM ({counts})"""


STATES = """st AS (SELECT coalesce(pr.left_id,tr.left_id) left_id, coalesce(pr.right_id,tr.right_id) right_id,
CASE WHEN tr.left_id IS NULL THEN 'FP' WHEN pr.left_id IS NULL THEN 'FN' ELSE 'TP' END state FROM pr FULL JOIN tr ON pr.left_id=tr.left_id AND pr.right_id=tr.right_id)"""
COUNTED = "SELECT count(*) FILTER (state='TP') tp, count(*) FILTER (state='FP') fp, count(*) FILTER (state='FN') fn FROM st"


def labels(y: int = 12, w: int = 35) -> str:
    """CTEs ``ly`` and ``lw`` over ``lp`` of the sellers."""
    return f"""ap AS (SELECT a.spec_id left_id, b.spec_id right_id, CAST(a.entity=b.entity AS INTEGER) label FROM lp a JOIN lp b ON a.spec_id<b.spec_id),
ly AS (SELECT * FROM ap WHERE left_id < {y}*100000 AND right_id < {y}*100000),
lw AS (SELECT * FROM ap WHERE (left_id < {y}*100000 AND right_id < {y}*100000) OR (31*left_id+17*right_id)%100<72)"""


def words(n: int | None = 4, useless: str = "()", source: str = "lp", alias: bool = False) -> str:
    """CTE ``wd``: distinct words kept of each spec."""
    out = f"list_filter(regexp_split_to_array(lower(title),'\\s+'), lambda x: x<>''{'' if useless == '()' else f' AND x NOT IN {useless}'})"
    if alias:
        out = f"list_transform({out}, lambda x: CASE x WHEN 'brnd' THEN 'brand' ELSE x END)"
    if n is not None:
        out = f"({out})[1:{n}]"
    return f"wd AS (SELECT DISTINCT spec_id, unnest({out}) token FROM {source})"


STATS = "bs AS (SELECT token, count(*) AS size, CAST(count(*)*(count(*)-1)//2 AS BIGINT) comparisons FROM wd GROUP BY 1)"
SUMMARY = "SELECT count(*) blocks, count(*) FILTER (size>1) shared_blocks, CAST(sum(comparisons) AS BIGINT) comparisons, max(size) largest FROM bs"
CANDIDATES = "ca AS (SELECT DISTINCT a.spec_id left_id, b.spec_id right_id FROM wd a JOIN wd b ON a.token=b.token AND a.spec_id<b.spec_id)"
DOCS = "lp AS (SELECT doc_id spec_id, source, text title FROM documents)"
PAGES = "lp AS (SELECT page_id spec_id, regexp_extract(url,'^[a-z]+://([^/?#]+)',1) AS source, replace(regexp_extract(html,'<title>([^<]*)</title>',1),'&amp;','&') title FROM pages)"


def q(*ctes: str, select: str) -> str:
    return f"WITH RECURSIVE {', '.join(ctes)} {select}"
