"""Inputs that the experiments need and the given tables lack: renamed sites, perturbed records, reviewers, snapshots.

Each is one SELECT over the given tables, in words that Spark SQL and DuckDB both know, so that both start from the
same rows. Choices come from md5 digits of keys; nothing is random, and nothing is written.
"""

from __future__ import annotations

import hashlib
from functools import cache

from pyspark.sql import DataFrame, SparkSession

_HEX = "0123456789abcdef"
#: Syllables of three letters, one for each hex digit.
_SYLLABLES = "barcoldeneragibhelironjetkamlotmirnavolepunrosten"[:48]


def digit(key: str, at: int) -> str:
    """SQL: the number (0 to 15) of a hex digit of md5(key)."""
    return f"(instr('{_HEX}', substr(md5({key}), {at}, 1)) - 1)"


def choice(key: str, m: int) -> str:
    """SQL: a number from 0 to m-1 made from two hex digits of md5(key)."""
    return f"((16 * {digit(key, 1)} + {digit(key, 2)}) % {m})"


def _word(key: str, at: int, n: int) -> str:
    return " || ".join(f"substr('{_SYLLABLES}', 1 + 3 * {digit(key, at + i)}, 3)" for i in range(n))


def run(spark: SparkSession, d: str, sql: str) -> DataFrame:
    """The SELECT on the tables of ``d``: their names stand in braces."""
    return spark.sql(sql.format_map(_Paths(d)))


def duck(sql: str) -> str:
    """The same SELECT on registered views."""
    return sql.format_map(_Names())


class _Paths(dict):
    def __init__(self, d: str):
        super().__init__()
        self.d = d

    def __missing__(self, k: str) -> str:
        return f"parquet.`{self.d}/{k}.parquet`"


class _Names(dict):
    def __missing__(self, k: str) -> str:
        return k


# ---------------------------------------------------------------- perturbed records of a class (party)

_ID = "CAST(k AS STRING)"
#: What the key of a namesake, another entity of the same name and street, has more.
NAMESAKE = 1_000_000_000
RECORDS = f"""
SELECT record_id, orig_id, concat('s', CAST({choice("record_id", 8)} AS STRING)) AS site, name, address, phone, nation, balance FROM (
  SELECT concat('a', {_ID}) AS record_id, k AS orig_id, name, address, phone, nation, balance FROM base
  UNION ALL
  SELECT concat('b', {_ID}), k,
    CASE {choice(f"concat('nm', {_ID})", 6)} WHEN 0 THEN concat(substr(name, 1, 1), substr(name, 3, 1), substr(name, 2, 1), substr(name, 4)) WHEN 1 THEN concat(upper(name), ' inc') WHEN 2 THEN concat(substr(name, 1, 3), substr(name, 5)) ELSE name END,
    CASE {choice(f"concat('ad', {_ID})", 4)} WHEN 0 THEN concat(substr(address, 1, 3), substr(address, 5)) WHEN 1 THEN concat(substr(address, 1, 14), ' st') ELSE address END,
    CASE {choice(f"concat('ph', {_ID})", 5)} WHEN 0 THEN NULL WHEN 1 THEN concat(substr(phone, 1, 9), 'x') ELSE phone END,
    nation, CASE {choice(f"concat('ba', {_ID})", 4)} WHEN 0 THEN floor(balance * 1.005 * 100) / 100 WHEN 1 THEN floor(balance * 1.25) ELSE balance END
  FROM base WHERE {choice(f"concat('copy', {_ID})", 5)} = 0
  UNION ALL
  SELECT concat('c', {_ID}), k + {NAMESAKE}, name, concat(substr(address, 1, 9), ' ', {_word(f"concat('z', {_ID})", 1, 3).replace(' || ', ', ')}, ' ', CAST({choice(f"concat('zn', {_ID})", 200)} AS STRING)),
    substr(md5(concat('q', {_ID})), 1, 10), nation, floor(balance * {choice(f"concat('zb', {_ID})", 100)} / 64)
  FROM base WHERE {choice(f"concat('same', {_ID})", 8)} = 0
) r"""


def _base(table: str, key: str, nation: str, balance: str) -> str:
    k = f"CAST({key} AS STRING)"
    return f"""SELECT {key} AS k, concat({_word(f"concat('n', {k})", 1, 3).replace(' || ', ', ')}, ' ', {_word(f"concat('m', {k})", 1, 2).replace(' || ', ', ')}) AS name,
  concat({_word(f"concat('s', {k})", 3, 3).replace(' || ', ', ')}, ' ', {_word(f"concat('t', {k})", 5, 3).replace(' || ', ', ')}, ' ', CAST({choice(f"concat('h', {k})", 200)} AS STRING)) AS address,
  substr(md5(concat('p', {k})), 1, 10) AS phone, {nation} AS nation, {balance} AS balance FROM {{{table}}}"""


#: record_id, orig_id, site, name, address, phone, nation, balance: all customers, a copy of one in five with up to four
#: fields changed at once, and a namesake of one in eight.
PARTY = RECORDS.replace("FROM base", f"FROM ({_base('customer', 'c_custkey', 'c_nationkey', 'c_acctbal')}) base")
#: The same for suppliers: the providers of claims.
PROVIDERS = RECORDS.replace("FROM base", f"FROM ({_base('supplier', 's_suppkey', 's_nationkey', 's_acctbal')}) base")
#: Some values missing: one in eight names, phones and balances of PARTY.
PARTY_NULLS = f"""SELECT record_id, orig_id, site, CASE WHEN {choice("concat('n0', record_id)", 8)} = 0 THEN NULL ELSE name END AS name, address,
  CASE WHEN {choice("concat('p0', record_id)", 8)} = 0 THEN NULL ELSE phone END AS phone, nation,
  CASE WHEN {choice("concat('b0', record_id)", 8)} = 0 THEN NULL WHEN {choice("concat('b9', record_id)", 40)} = 0 THEN -9999.0 ELSE balance END AS balance FROM ({PARTY}) p"""
_CL = "concat(CAST(l_orderkey AS STRING), '-', CAST(l_linenumber AS STRING), '-', CAST(l_partkey AS STRING))"
#: claim_id, the provider's name, phone and nation as written on the claim (some changed or missing), truth, amount.
CLAIMS = f"""SELECT claim_id, prov_truth, amount, nation, CASE kind WHEN 1 THEN concat(substr(name, 1, 1), substr(name, 3, 1), substr(name, 2, 1), substr(name, 4)) WHEN 2 THEN upper(name) WHEN 3 THEN NULL ELSE name END AS name,
  CASE kind WHEN 0 THEN NULL WHEN 2 THEN concat(substr(phone, 1, 9), 'x') WHEN 4 THEN NULL ELSE phone END AS phone
  FROM (SELECT {_CL} AS claim_id, l_suppkey AS prov_truth, CAST(l_extendedprice AS DECIMAL(18, 2)) AS amount, name, phone, nation, {choice(f"concat({_CL}, 'c')", 8)} AS kind
    FROM {{lineitem}} JOIN ({_base('supplier', 's_suppkey', 's_nationkey', 's_acctbal')}) base ON l_suppkey = k) x"""
#: customer, and its next snapshot: some rows gone, some balances changed, some rows new.
SNAPSHOT_1 = "SELECT c_custkey, c_name, c_acctbal FROM {customer}"
SNAPSHOT_2 = f"""SELECT c_custkey, c_name, CASE WHEN {choice("concat('u', CAST(c_custkey AS STRING))", 20)} = 0 THEN c_acctbal + 1 ELSE c_acctbal END AS c_acctbal FROM {{customer}} WHERE {choice("concat('d', CAST(c_custkey AS STRING))", 33)} <> 0
UNION ALL SELECT c_custkey + 1000000, c_name, c_acctbal FROM {{customer}} WHERE {choice("concat('i', CAST(c_custkey AS STRING))", 50)} = 0"""

# ---------------------------------------------------------------- reviewers, tasks, answers

REVIEWERS = f"""SELECT reviewer_id, domain, CAST(0.55 + {choice("concat('r', CAST(reviewer_id AS STRING), domain)", 40)} / 100.0 AS DOUBLE) AS rating, {choice("concat('l', CAST(reviewer_id AS STRING))", 33)} < 18 AS logs_in
FROM (SELECT c_custkey AS reviewer_id FROM {{customer}} WHERE c_custkey < 33) r CROSS JOIN (SELECT DISTINCT lang AS domain FROM {{documents}}) l"""
TASKS = """SELECT task_id, domain, truth, r FROM (SELECT l.doc_id AS task_id, lang AS domain, quality = 1 AS truth, row_number() OVER (ORDER BY md5(CAST(l.doc_id AS STRING)), l.doc_id) - 1 AS r
  FROM {labels} l JOIN {documents} d ON l.doc_id = d.doc_id) t WHERE r < 236"""
ASSIGNMENTS = f"""SELECT t.task_id, t.domain, t.truth, v.reviewer_id, v.rating, v.logs_in FROM ({TASKS}) t JOIN ({REVIEWERS}) v
  ON v.domain = t.domain AND (v.reviewer_id = t.r % 33 OR v.reviewer_id = (t.r + 1 + CAST(floor(t.r / 33) AS BIGINT)) % 33)"""
_ROLL = "(256 * {a} + 16 * {b} + {c})".format(**{x: digit("concat('v', CAST(task_id AS STRING), '-', CAST(reviewer_id AS STRING))", i) for i, x in enumerate("abc", 1)})
RESPONSES = f"""SELECT task_id, domain, truth, reviewer_id, rating, CASE WHEN {_ROLL} < rating * 4096 THEN truth ELSE NOT truth END AS answer FROM ({ASSIGNMENTS}) a WHERE logs_in"""

# ---------------------------------------------------------------- sites with renamed attributes

#: Table, number of sites, key, class, and (canonical name, column, kind: s string, n number, i integer).
SITES = (
    ("customer", 8, "c_custkey", "party", (("name", "c_name", "s"), ("nationkey", "c_nationkey", "i"), ("acctbal", "c_acctbal", "n"), ("segment", "c_mktsegment", "s"))),
    ("supplier", 4, "s_suppkey", "party", (("name", "s_name", "s"), ("nationkey", "s_nationkey", "i"), ("acctbal", "s_acctbal", "n"))),
    ("part", 8, "p_partkey", "item", (("title", "p_name", "s"), ("brand", "p_brand", "s"), ("kind", "p_type", "s"), ("size", "p_size", "i"), ("retailprice", "p_retailprice", "n"))),
    ("orders", 6, "o_orderkey", "order", (("custkey", "o_custkey", "i"), ("orderstatus", "o_orderstatus", "s"), ("totalprice", "o_totalprice", "n"), ("orderpriority", "o_orderpriority", "s"))),
    ("lineitem", 6, "l_orderkey", "line", (("quantity", "l_quantity", "n"), ("discount", "l_discount", "n"), ("tax", "l_tax", "n"), ("returnflag", "l_returnflag", "s"), ("linestatus", "l_linestatus", "s"))),
    ("events", 6, "event_id", "event", (("user_id", "user_id", "i"), ("event_type", "event_type", "s"), ("value", "value", "n"))),
    ("nation", 2, "n_nationkey", "place", (("nationname", "n_name", "s"), ("regionkey", "n_regionkey", "i"))),
)
#: Other words for canonical names.
SYNONYMS = (
    ("title", "label"), ("acctbal", "balance"), ("nationkey", "country"), ("segment", "market"), ("brand", "make"), ("kind", "type"), ("size", "dimension"), ("retailprice", "price"), ("custkey", "client"),
    ("orderstatus", "state"), ("totalprice", "amount"), ("orderpriority", "urgency"), ("quantity", "qty"), ("discount", "rebate"), ("tax", "vat"), ("returnflag", "returned"), ("linestatus", "status"),
    ("user_id", "visitor"), ("event_type", "action"), ("value", "measure"), ("nationname", "land"), ("regionkey", "area"), ("name", "caption"),
    ("vendor", "supplier"), ("supplier", "party"), ("client", "party"), ("cost", "amount"), ("town", "city"), ("city", "place"),
)


def _pick(key: str, m: int) -> int:
    return int(hashlib.md5(key.encode()).hexdigest()[:2], 16) % m


def _renamed(site: str, canon: str, position: int) -> str:
    """Exact, abbreviated (vowels out), misspelt (two letters swapped), another word, or opaque, by md5 of site and name."""
    way = _pick(f"{site}.{canon}", 10)
    if way < 4:
        return canon
    if way < 6:
        return f"{site[0]}_{canon}"
    if way == 6:
        return canon[0] + "".join(c for c in canon[1:] if c not in "aeiou")
    if way == 7:
        return canon[:1] + canon[2:3] + canon[1:2] + canon[3:]
    return dict(SYNONYMS)[canon] if way == 8 else f"col{position}"


@cache
def attributes() -> tuple[tuple[str, str, str, str, str, bool], ...]:
    """(attr_id, site, name, class, canonical, training) of all sites; every fourth site is a labelled one."""
    rows, at = [], 0
    for table, n, _, cls, cols in SITES:
        for i in range(n):
            site = f"{table}{i}"
            rows += [(f"{site}.{_renamed(site, c, j)}", site, _renamed(site, c, j), cls, c, at % 4 == 0) for j, (c, _, _) in enumerate(cols)]
            at += 1
    return tuple(rows)


def _text(column: str, kind: str) -> str:
    """SQL: a value as text; doubles as whole hundredths, as engines print doubles differently."""
    return {"s": column, "i": f"CAST({column} AS STRING)", "n": f"CAST(CAST(round({column} * 100) AS BIGINT) AS STRING)"}[kind]


#: site, canon, value, num of every value of every site.
OBSERVATIONS = " UNION ALL ".join(
    f"SELECT concat('{table}', CAST({key} % {n} AS STRING)) AS site, '{canon}' AS canon, {_text(col, kind)} AS value, {'NULL' if kind == 's' else f'CAST({col} AS DOUBLE)'} AS num FROM {{{table}}}" for table, n, key, _, cols in SITES for canon, col, kind in cols
)
ATTRIBUTES = "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{s}', '{n}', '{c}', '{k}', {str(t).lower()})" for a, s, n, c, k, t in attributes()) + ") AS t(attr_id, site, name, class_id, canon, training)"
#: side l: attributes of the unlabelled sites; side r: canonical attributes (class.canon), known from the labelled sites.
NAMES = f"SELECT DISTINCT CASE WHEN training THEN 'r' ELSE 'l' END AS side, CASE WHEN training THEN concat(class_id, '.', canon) ELSE attr_id END AS id, CASE WHEN training THEN canon ELSE name END AS name FROM ({ATTRIBUTES}) a"
_COUNTS = lambda key, n, table, cols: f"SELECT concat('{table}', CAST({key} % {n} AS STRING)) AS site, " + ", ".join(f"count({col}) AS n{i}" for i, (_, col, _) in enumerate(cols)) + f" FROM {{{table}}} GROUP BY 1"
#: site, canon: the attributes that have a value in the rows of a site, by one scan of each table.
SEEN = " UNION ALL ".join(
    f"SELECT site, canon FROM ({_COUNTS(key, n, table, cols)}) c CROSS JOIN (VALUES {', '.join(f"('{canon}')" for canon, _, _ in cols)}) AS k(canon) WHERE CASE canon {' '.join(f"WHEN '{canon}' THEN n{i}" for i, (canon, _, _) in enumerate(cols))} END > 0" for table, n, key, _, cols in SITES
)
#: ATTRIBUTES of which the given tables hold values, and the sides of NAMES made of them.
ATTRIBUTES_SEEN = f"SELECT a.* FROM ({ATTRIBUTES}) a JOIN ({SEEN}) s ON a.site = s.site AND a.canon = s.canon"
NAMES_SEEN = NAMES.replace(ATTRIBUTES, ATTRIBUTES_SEEN)
VALUES = f"SELECT CASE WHEN training THEN 'r' ELSE 'l' END AS side, CASE WHEN training THEN concat(class_id, '.', a.canon) ELSE attr_id END AS id, o.value, o.num FROM ({OBSERVATIONS}) o JOIN ({ATTRIBUTES}) a ON o.site = a.site AND o.canon = a.canon"
TRUTH = f"SELECT attr_id, site, concat(class_id, '.', canon) AS canon_id, class_id FROM ({ATTRIBUTES}) a WHERE NOT training"
SYNONYM_ROWS = "SELECT * FROM (VALUES " + ", ".join(f"('{b}', '{a}')" if i < 23 else f"('{a}', '{b}')" for i, (a, b) in enumerate(SYNONYMS)) + ") AS t(narrow, broad)"

# ---------------------------------------------------------------- learning from the labelled sites alone

#: Every second labelled site is held to be new, with the others known: what weights are learned from.
_HALF = "dense_rank() OVER (ORDER BY site) % 2 = 0"
_TRAINING = f"SELECT attr_id, site, name, class_id, canon, {_HALF} AS incoming FROM ({ATTRIBUTES}) a WHERE training"
NAMES_TRAIN = f"SELECT DISTINCT CASE WHEN incoming THEN 'l' ELSE 'r' END AS side, CASE WHEN incoming THEN attr_id ELSE concat(class_id, '.', canon) END AS id, CASE WHEN incoming THEN name ELSE canon END AS name FROM ({_TRAINING}) t"
VALUES_TRAIN = f"SELECT CASE WHEN incoming THEN 'l' ELSE 'r' END AS side, CASE WHEN incoming THEN attr_id ELSE concat(class_id, '.', a.canon) END AS id, o.value, o.num FROM ({OBSERVATIONS}) o JOIN ({_TRAINING}) a ON o.site = a.site AND o.canon = a.canon"
TRUTH_TRAIN = f"SELECT attr_id, site, concat(class_id, '.', canon) AS canon_id, class_id FROM ({_TRAINING}) a WHERE incoming"
#: Numbers of parts in inches, centimetres and hundredths, as notebooks of three laboratories write them.
LAB_UNITS = """SELECT concat('lab', CAST(p_partkey % 3 AS STRING)) AS lab, attr, CASE WHEN p_partkey % 3 = 0 THEN num WHEN p_partkey % 3 = 1 THEN num * 2.5 ELSE num * 128 END AS num FROM (
  SELECT p_partkey, 'size' AS attr, CAST(p_size AS DOUBLE) AS num FROM {part} UNION ALL SELECT p_partkey, 'price', CAST(p_retailprice AS DOUBLE) FROM {part} UNION ALL SELECT s_suppkey, 'balance', abs(s_acctbal) + 1 FROM {supplier} UNION ALL SELECT l_orderkey, 'quantity', CAST(l_quantity AS DOUBLE) FROM {lineitem} UNION ALL SELECT l_orderkey, 'charge', CAST(l_extendedprice AS DOUBLE) FROM {lineitem}) x"""
