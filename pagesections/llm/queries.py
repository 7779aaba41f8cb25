"""The operators' queries over the whole tables, and SQL where it can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .ann import op7_ann
from .bpe import op2_bpe
from .flac import op3_flac
from .langid import op5_langid
from .mixing import op1_mixing
from .packing import op4_packing
from .quality import op6_quality
from .reshard import op9_reshard
from .simhash import op8_simhash
from .warc import op10_warc


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_mixing, op2_bpe, op3_flac, op4_packing, op5_langid, op6_quality, op7_ann, op8_simhash, op9_reshard, op10_warc)}


def oracle_sql() -> dict[str, str]:
    return {
        "op10_warc": """
            with h as (select page_id, strlen(coalesce(html, '')) as n, sha256(coalesce(html, '')) as g from pages),
            m as (select g, min(page_id) as o from h where n >= 100 group by g)
            select page_id, n as payload_bytes, g as payload_digest,
                   case when o is null or o = page_id then 'response' else 'revisit' end as record_type,
                   case when o <> page_id then o end as refers_to
            from h left join m using (g)""",
    }
