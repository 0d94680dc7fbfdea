"""Query of operator 4 and its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from commflow.llm import warc
from commflow.llm.shared import read_table


def op4_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every page as it stands in the archives."""
    index = warc.write(read_table(spark, sf_dir, "pages").select("page_id", "url", "html"), min_bytes=0)
    return warc.read(index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


_LETTERS = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
_BASE32 = " || ".join(f"substr('{_LETTERS}', ((('0x' || substr(h, {1 + 5 * k}, 5))::BIGINT >> {s}) & 31)::INT + 1, 1)" for k in range(8) for s in (15, 10, 5, 0))

QUERIES = {"op4_warc": op4_warc}
ORACLES = {
    "op4_warc": f"""
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha1(coalesce(html, '')) AS h, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS last_id FROM pages)
SELECT page_id, payload_bytes, {_BASE32} AS payload_digest, CASE WHEN page_id = last_id THEN 'response' ELSE 'revisit' END AS record_type,
    CASE WHEN page_id <> last_id THEN last_id END AS refers_to
FROM p"""
}
