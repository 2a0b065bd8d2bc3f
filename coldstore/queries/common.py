"""What the query modules share: registration and the oracle's own byte-string tables."""

from __future__ import annotations


class Registry:
    def __init__(self) -> None:
        self.queries, self.oracles = {}, {}

    def __call__(self, name: str, sql: str | None = None):
        def keep(f):
            self.queries[name] = f
            if sql:
                self.oracles[name] = sql
            return f

        return keep


# Records as upper-case hex, with hex offsets in an order: DuckDB cannot slice blobs, so bytes are pairs of characters.
REC = {
    "benchmark": "SELECT item_id AS rec_id, hex(encode(text)) AS h FROM benchmark WHERE text IS NOT NULL",
    "documents": "SELECT doc_id AS rec_id, hex(encode(text)) AS h FROM documents WHERE text IS NOT NULL",
    "pages": "SELECT page_id AS rec_id, hex(encode(html)) AS h FROM pages WHERE html IS NOT NULL",
    "conversations": "SELECT conv_id AS rec_id, hex(encode(string_agg(coalesce(role,'') || ': ' || coalesce(text,'') || chr(10), '' ORDER BY turn))) AS h FROM conversations GROUP BY 1",
    "orders": "SELECT o_orderkey AS rec_id, hex(encode(o_orderkey || ',' || o_custkey || ',' || strftime(o_orderdate, '%Y-%m-%d') || ',' || coalesce(items, '') || chr(10))) AS h FROM orders LEFT JOIN (SELECT l_orderkey, string_agg(l_partkey || '|' || CAST(l_quantity AS INT), ';' ORDER BY l_linenumber, l_partkey || '|' || CAST(l_quantity AS INT)) AS items FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey",
}
ORDER = {
    "arrival": "rec_id",
    "homogenised": "md5('42:' || rec_id), rec_id",
}


def offsets(table: str, order: str = "arrival") -> str:
    """CTEs rec(rec_id, h, n) and off(rec_id, h, n, off)."""
    return f"rec AS (SELECT *, CAST(length(h)//2 AS BIGINT) AS n FROM ({REC[table]})), off AS (SELECT *, CAST(coalesce(sum(n) OVER (ORDER BY {ORDER[order]} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off FROM rec)"


def stream(table: str, order: str = "arrival") -> str:
    """CTE s(h): the whole byte string in hex."""
    return f"rec AS ({REC[table]}), s AS (SELECT string_agg(h, '' ORDER BY {ORDER[order]}) AS h FROM rec)"


def blocks(table: str, bale: int, block: int, order: str = "arrival") -> str:
    """CTE blk(bale_id, block_no, h) of the byte string cut into bales and blocks."""
    return f"{stream(table, order)}, cut AS (SELECT h, length(h)//2 AS total FROM s), bal AS (SELECT substr(h, 2*b*{bale}+1, 2*{bale}) AS bh, b AS bale_id FROM cut, range(0, CAST(ceil(total/{bale}.0) AS BIGINT)) r(b)), blk AS (SELECT bale_id, k AS block_no, substr(bh, 2*k*{block}+1, 2*{block}) AS h FROM bal, range(0, CAST(ceil(length(bh)/2/{block}.0) AS BIGINT)) r(k))"
