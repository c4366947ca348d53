"""Registry of the training-data operators' queries and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat, langid, media, mixing, pieces, quality, rules, simhash, tokenbin, warc

Query = Callable[[SparkSession, str], DataFrame]


def queries() -> dict[str, Query]:
    return {
        "op1_langid": langid.op1_langid,
        "op2_quality": quality.op2_quality,
        "op3_tokenbin": tokenbin.op3_tokenbin,
        "op4_warc": warc.op4_warc,
        "op5_mixing": mixing.op5_mixing,
        "op6_chat": chat.op6_chat,
        "op7_media": media.op7_media,
        "op8_simhash": simhash.op8_simhash,
        "op9_rules": rules.op9_rules,
        "rules_base": rules.rules_base,
        "op10_pieces": pieces.op10_pieces,
    }


def oracle_sql() -> dict[str, str]:
    return {"op4_warc": warc.OP4_SQL, "op5_mixing": mixing.OP5_SQL, "op6_chat": chat.OP6_SQL, "rules_base": rules.BASE_SQL}
