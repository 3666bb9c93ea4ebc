"""Redaction takes whole private keys out of a text."""

from __future__ import annotations

import base64
import random

import pytest

from synopsis_engine.llm import secret_scan

BODY = base64.b64encode(random.Random(3).randbytes(1210)).decode()
LINES = [BODY[i : i + 64] for i in range(0, len(BODY), 64)]
KEY, BEGIN, END = "\n".join(LINES), "-----BEGIN RSA PRIVATE KEY-----", "-----END RSA PRIVATE KEY-----"
HEAD = "Proc-Type: 4,ENCRYPTED\nDEK-Info: AES-128-CBC,0011\n\n"
CASES = {
    "whole": (f"before {BEGIN}\n{KEY}\n{END} after", "before [REDACTED] after"),
    "windows": (f"a {BEGIN}\r\n" + "\r\n".join(LINES) + f"\r\n{END}\r\nb", "a [REDACTED]\r\nb"),
    "headers": (f"{BEGIN}\n{HEAD}{KEY}\n{END}\nx", "[REDACTED]\nx"),
    "escaped": (f'{{"key": "{BEGIN}\\n' + "\\n".join(LINES) + f'\\n{END}\\n"}}', '{"key": "[REDACTED]\\n"}'),
    "no end": (f"a {BEGIN}\n{KEY}\n\nplain words follow - here.", "a [REDACTED]\n\nplain words follow - here."),
    "no end, headers": (f"{BEGIN}\n{HEAD}{KEY}", "[REDACTED]"),
    "cut, then whole": (f"{BEGIN}\n{LINES[0]}\n\nwords of prose\n{BEGIN}\n{KEY}\n{END}", "[REDACTED]\n\nwords of prose\n[REDACTED]"),
    "two": (f"{BEGIN}\n{KEY}\n{END} and {BEGIN}\n{KEY}\n{END}", "[REDACTED] and [REDACTED]"),
    "marker": (f"the line {BEGIN} starts a key", "the line [REDACTED] starts a key"),
    "dashes": (f"{BEGIN} " + "a-b " * 50_000, "[REDACTED] " + "a-b " * 50_000),
    "public": ("-----BEGIN PUBLIC KEY-----\nabc\n-----END PUBLIC KEY-----", "-----BEGIN PUBLIC KEY-----\nabc\n-----END PUBLIC KEY-----"),
}


def test_whole_keys_are_redacted(spark):
    names = list(CASES)
    docs = spark.createDataFrame([(i, CASES[n][0]) for i, n in enumerate(names)], "doc_id long, text string")
    got = {names[r["doc_id"]]: r["text"] for r in secret_scan.redacted(docs).collect()}
    assert got == {n: want for n, (_, want) in CASES.items()}


@pytest.mark.parametrize("rule", [r for r in secret_scan.WHOLE if r.kind == "private_key"])
def test_index_still_keeps_them(rule):
    query = secret_scan.trigram_query(rule.pattern)
    assert query != secret_scan.ALL
    assert any(all(t in BEGIN.lower() for t in alternative) for alternative in query)
