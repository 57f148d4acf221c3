"""The ``opN_`` queries of this subpackage and their SQL."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from . import byte_bpe, chat, exact_dedup, fingerprints, licenses, mixing, near_dedup, repeats, toxicity, url_filter

_shipped: set[str] = set()


def ship(spark) -> None:
    """Send this package to the session's Python workers, once, so that they need no path of their own to it."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    root = Path(__file__).resolve().parents[2]
    target = Path(tempfile.mkdtemp(prefix="trajagg-ship-")) / "trajagg_package.zip"
    with zipfile.ZipFile(target, "w") as z:
        for f in sorted((root / "trajagg").rglob("*.py")):
            z.write(f, f.relative_to(root))
    spark.sparkContext.addPyFile(str(target))
    _shipped.add(app)


def _with_package(query):
    def run(spark, sf_dir):
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries():
    found = {
        "op1_mix_sources": mixing.op1_mix_sources,
        "op2_url_filter": url_filter.op2_url_filter,
        "op3_chat_conversations": chat.op3_chat_conversations,
        "op3_chat_format": chat.op3_chat_format,
        "op3_chat_quoted": chat.op3_chat_quoted,
        "op4_fingerprints": fingerprints.op4_fingerprints,
        "op5_near_dedup": near_dedup.op5_near_dedup,
        "op6_toxicity": toxicity.op6_toxicity,
        "op7_byte_bpe": byte_bpe.op7_byte_bpe,
        "op8_exact_dedup": exact_dedup.op8_exact_dedup,
        "op9_license_scan": licenses.op9_license_scan,
        "op10_suffix_dedup": repeats.op10_suffix_dedup,
    }
    return {name: _with_package(f) for name, f in found.items()}


def oracle_sql():
    return {
        "op2_url_filter": url_filter.ORACLE,
        "op3_chat_conversations": chat.CONVERSATIONS_ORACLE,
        "op3_chat_format": chat.ORACLE,
        "op3_chat_quoted": chat.QUOTED_ORACLE,
        "op8_exact_dedup": exact_dedup.ORACLE,
        "op9_license_scan": licenses.ORACLE,
    }
