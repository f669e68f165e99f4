"""Pieces of SQL, for DuckDB, from which the checks are put together.

Long layout throughout: ``tx`` holds (tid, item_id) without repeats.
"""

from __future__ import annotations

from privmine.functions.noise import geometric_sql

TOKENS = "select {id} as tid, unnest(list_distinct(regexp_extract_all(lower({text}), '[a-z]+'))) as item from {table}"
STRIPPED = r"regexp_replace(regexp_replace(regexp_replace(html, '<script\b.*?</script>', ' ', 'gis'), '<style\b.*?</style>', ' ', 'gis'), '<[^>]*>', ' ', 'gs')"
BENCH = "select distinct unnest(regexp_extract_all(lower(text), '[a-z]+')) as item from benchmark"


def pairs(db: str) -> str:
    group, _, item = db.partition("_")
    if group in ("order", "cust") and item in ("brand", "type", "size", "part", "supp"):
        column = {"part": "l_partkey", "supp": "l_suppkey"}.get(item, f"p_{item}")
        tid = "o_custkey" if group == "cust" else "l_orderkey"
        joins = " join part on l_partkey = p_partkey" if item in ("brand", "type", "size") else ""
        joins += " join orders on l_orderkey = o_orderkey" if group == "cust" else ""
        return f"select distinct {tid} as tid, cast({column} as varchar) as item from lineitem{joins}"
    if db == "userday_event":
        return "select distinct user_id * 100000 + date_diff('day', date '1970-01-01', cast(ts as date)) as tid, event_type as item from events"
    if db == "user_eventhour":
        return "select distinct user_id as tid, event_type || '@' || cast(hour(ts) as varchar) as item from events"
    if db in ("doc_word_en", "doc_bench_en"):
        found = TOKENS.format(id="doc_id", text="text", table="documents where lang = 'en'")
        return f"select distinct tid, item from ({found})" + (f" where item in ({BENCH})" if db == "doc_bench_en" else "")
    if db == "conv_word":
        return f"select distinct tid, item from ({TOKENS.format(id='conv_id', text='text', table='conversations')})"
    return f"select distinct tid, item from ({TOKENS.format(id='page_id', text=STRIPPED, table='pages')})"


def alphabet(db: str) -> str:
    item = db.partition("_")[2]
    if db.startswith(("order_", "cust_")):
        table, column = {"supp": ("supplier", "s_suppkey"), "part": ("part", "p_partkey")}.get(item, ("part", f"p_{item}"))
        return f"select distinct cast({column} as varchar) as item from {table}"
    if db == "userday_event":
        return "select distinct event_type as item from events"
    if db == "user_eventhour":
        return "select event_type || '@' || cast(h as varchar) as item from (select distinct event_type from events), range(24) t(h)"
    return BENCH if db == "doc_bench_en" else f"select distinct item from ({pairs(db)})"


def base(db: str) -> str:
    """CTEs letters, tx, n."""
    return f"""letters as (select cast(row_number() over (order by item) - 1 as integer) as item_id, item from ({alphabet(db)})),
tx as (select tid, item_id from ({pairs(db)}) join letters using (item)),
n as (select count(distinct tid) as n from tx)"""


def histogram(card_max: int, rate: float | None, seed: str = "1") -> str:
    """CTE hist (card, noisy, frac)."""
    noise = f" + {geometric_sql(seed, str(rate), 'hist', 'c.card')}" if rate else ""
    return f"""hist as (select c.card, coalesce(x.cnt, 0){noise} as noisy, (coalesce(x.cnt, 0){noise}) / cast(n.n as double) as frac
  from (select cast(range as integer) as card from range(1, {card_max + 1})) c cross join n
  left join (select card, count(*) as cnt from (select tid, count(*) as card from tx group by tid) group by card) x on x.card = c.card)"""


CAP = """cap as (select coalesce(min(case when share >= 0.85 then card end), max(card)) as cap
  from (select card, sum(frac) over (order by card rows unbounded preceding) as share from hist))"""


def cut(seed: str = "1", stage: str = "cut", source: str = "tx", cap: str = "(select cap from cap)") -> str:
    """The random cut of ``source``, as a select."""
    return f"select tid, item_id from (select tid, item_id, row_number() over (partition by tid order by sha256(concat_ws('|', '{seed}', '{stage}', cast(tid as varchar), cast(item_id as varchar)))) as r from {source}) where r <= {cap}"


def survival(size: int, h: str, cap: str) -> str:
    product = " * ".join(f"(({cap} - {k}) / cast({h} - {k} as double))" for k in range(size))
    return f"(case when {size} > {cap} then 0.0 when {h} <= {cap} then 1.0 else {product} end)"


def retain(size: int) -> str:
    """One number: mean survival over hist."""
    s = survival(size, "card", "(select cap from cap)")
    return f"(select case when sum(frac) <= 0 or sum(frac * {s}) <= 0 then (case when (select cap from cap) >= {size} then 1.0 else 0.0 end) else least(1.0, greatest(1e-6, sum(frac * {s}) / sum(frac))) end from hist where card >= {size})"


def estimates(source: str, rate: str, ratio: str, rho: float = 0.01) -> str:
    """``source`` (itemset, noisy) with report_est and extend_est: posterior sums written out."""
    tail = f"(-ln({rho}))"
    return f"""select itemset, noisy, sum(w * v) / sum(w) / max(ratio) as report_est,
    sum(w * (v + {tail} + sqrt({tail} * {tail} + 2 * {tail} * v))) / sum(w) / max(ratio) as extend_est
  from (select itemset, noisy, ratio, v, exp(-rate * (abs(noisy - v) - abs(noisy - mode))) as w
    from (select itemset, noisy, ratio, rate, mode, unnest(generate_series(greatest(0, mode - reach), least(nn, mode + reach))) as v
      from (select itemset, noisy, r.rate, r.ratio, n.n as nn, least(greatest(noisy, 0), n.n) as mode, cast(ceil(40 / r.rate) as bigint) as reach
        from {source} cross join (select {rate} as rate, {ratio} as ratio) r cross join n)))
  group by itemset, noisy"""


def singles(noise: str = "0") -> str:
    return "select itemset, support from (select cast(item_id as varchar) as itemset, count(*) as support from tx group by 1)"


def supports(size: int, source: str = "tx") -> str:
    """(itemset, support) of all itemsets of a size that occur, by self joins."""
    names = "abcdef"[:size]
    key = " || '|' || ".join(f"cast({x}.item_id as varchar)" for x in names)
    joins = "".join(f" join {source} {y} on {y}.tid = {x}.tid and {y}.item_id > {x}.item_id" for x, y in zip(names, names[1:]))
    return f"select {key} as itemset, count(*) as support from {source} a{joins} group by {', '.join(f'{x}.item_id' for x in names)}"
