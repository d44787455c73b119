"""Nearly sorted test relations as SQL on the given tables; the text runs on Spark and on DuckDB alike.

Each has a column ``pos`` (0 to n - 1) that gives the row order.
"""

from __future__ import annotations

import re


def jitter(mod: int, width: int) -> str:
    """orders: every ``mod``-th key goes somewhere else, the others move by less than ``width``."""
    return f"""SELECT o_orderkey AS pos,
 CASE WHEN o_orderkey % {mod} = 0 THEN (o_orderkey * 7919) % (SELECT count(*) FROM orders) ELSE o_orderkey + (o_orderkey * 31) % {width} END AS nkey, o.*
FROM orders o"""


APPEND = """SELECT CAST(row_number() OVER (ORDER BY CASE WHEN o_orderkey % 100 = 1 THEN 1 ELSE 0 END, o_orderkey) - 1 AS BIGINT) AS pos, o.* FROM orders o"""
THREE_RUNS = """SELECT CAST(row_number() OVER (ORDER BY o_orderkey % 3, o_orderkey) - 1 AS BIGINT) AS pos, o.* FROM orders o"""
REVERSE = """SELECT (SELECT count(*) FROM orders) - 1 - o_orderkey AS pos, o.* FROM orders o"""
#: ``src_pos`` is the row's place in the stored table: a view ``lineitem_pos`` has it.
CLUSTERED = """SELECT CAST(row_number() OVER (ORDER BY l_orderkey + CASE WHEN src_pos % 499 = 0 THEN (src_pos * 7919) % (SELECT count(*) FROM orders) ELSE (src_pos * 31) % 40 END, src_pos) - 1 AS BIGINT) AS pos, l.* FROM lineitem_pos l"""
LATE_EVENTS = """SELECT CAST(row_number() OVER (ORDER BY event_id + CASE WHEN event_id % 251 = 0 THEN 3000 + (event_id * 17) % 2000 ELSE (event_id * 31) % 60 END, event_id) - 1 AS BIGINT) AS pos, e.* FROM events e"""
WORD_COUNT = """SELECT CAST(row_number() OVER (ORDER BY n_chars, doc_id) - 1 AS BIGINT) AS pos, doc_id, n_chars, CAST(length(text) - length(replace(text, ' ', '')) + 1 AS BIGINT) AS words FROM documents"""
SWAPS = """SELECT o_orderkey AS pos, CASE WHEN o_orderkey % 2 = 0 THEN o_orderkey + 1 ELSE o_orderkey - 1 END AS nkey, o.* FROM orders o"""
ROTATE = """SELECT o_orderkey AS pos, (o_orderkey + 1) % (SELECT count(*) FROM orders) AS nkey, o.* FROM orders o"""
SET_A = f"""SELECT pos, CAST(floor(nkey / 4.0) AS BIGINT) AS v, pos % 3 AS g FROM ({jitter(97, 50)}) j"""
SET_B = f"""SELECT CAST(row_number() OVER (ORDER BY pos) - 1 AS BIGINT) AS pos, v, g FROM (SELECT pos, CAST(floor(nkey / 4.0) AS BIGINT) AS v, pos % 3 AS g FROM ({jitter(211, 20)}) j WHERE pos % 2 = 0) k"""
INTERIM = f"""SELECT CAST(row_number() OVER (ORDER BY pos) - 1 AS BIGINT) AS pos, l_orderkey, l_linenumber, l_quantity, o_totalprice FROM ({CLUSTERED}) c JOIN orders ON l_orderkey = o_orderkey WHERE o_totalprice > 250000"""


def sparse(percent: int, slots: int = 64) -> str:
    """orders with some rows deleted: ``slot_pos`` keeps the place in the file, of ``slots`` places a block."""
    return f"""SELECT o_orderkey AS slot_pos, CAST(floor(o_orderkey / {slots}.0) AS BIGINT) AS block, o_orderkey % {slots} AS slot, o.* FROM orders o WHERE (o_orderkey * 2654435761) % 100 < {percent}"""


#: The relations whose rows are numbered in some order, longest text first, as one may hold another.
NUMBERED = sorted((APPEND, THREE_RUNS, CLUSTERED, LATE_EVENTS, WORD_COUNT, SET_B, INTERIM), key=len, reverse=True)
_NUMBER = re.compile(r"CAST\(row_number\(\) OVER \(ORDER BY (.*?)\) - 1 AS BIGINT\) AS pos, ", re.S)


def ordered(text: str) -> str:
    """The rows of one of ``NUMBERED`` in their order, without the number."""
    order = _NUMBER.search(text)
    return f"{text[: order.start()]}{text[order.end() :]} ORDER BY {order[1]}"
