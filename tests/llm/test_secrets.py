from __future__ import annotations

import hashlib
import re
from collections import defaultdict

from reclink.llm import secrets

ASSIGN = re.compile(r"""((?:[pP][aA][sS][sS][wW][oO][rR][dD])|(?:[pP][aA][sS][sS][wW][dD])|(?:[sS][eE][cC][rR][eE][tT])|(?:[tT][oO][kK][eE][nN])|(?:[aA][pP][iI]_?[kK][eE][yY]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
BASE = (("assign", ASSIGN, 2, 6), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile("[0-9a-f]+"), 0, 24))


def spans(text):
    out = []
    for k, (kind, rx, g, n) in enumerate(BASE):
        out += [(m.start(), k, m.end(), kind, m.group(g)) for m in rx.finditer(text or "") if len(m.group(g)) >= n]
    base = sorted(out)
    for k, (kind, rx, g, n) in enumerate(secrets.MORE_KINDS, len(BASE)):
        out += [(m.start(), k, m.end(), kind, m.group(g)) for m in re.finditer(rx, text or "") if len(m.group(g)) >= n]
    return base, sorted(out)


def brute(rows):
    """Expected rows of (doc_id, owner, text)."""
    owners = defaultdict(set)
    for _, o, t in rows:
        for x in spans(t)[1]:
            owners[x[4]].add(o)
    out = []
    for i, _, t in rows:
        base, every = spans(t)
        line = lambda xs: ",".join(f"{x[3]}:{x[0]}:{x[2]}" for x in xs)
        example = sum(len(owners[x[4]]) >= 3 for x in every)
        out.append((i, *(sum(x[3] == k for x in base) for k in ("assign", "access", "hex")), hashlib.sha256(line(base).encode()).hexdigest(), line(every), len(every) - example, example))
    return sorted(out, key=str)


def test_whole_table_equals_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "source", "text").collect()
    assert sorted((tuple(r) for r in secrets.op4_secrets(spark, small).collect()), key=str) == brute([tuple(r) for r in docs])


KEY = "AKIA" + "Q7" * 8
CASES = [
    (1, "a", None), (2, "a", ""), (3, "a", "password=hunter22 and PASSWD : 'abcdef'"), (4, "b", "password=short secret=token=abcdefgh"),
    (5, "a", 'password="token" : abcdefg api_key=API_KEY=x1234567'), (6, "a", KEY + KEY + " AKIAAKIA" + "Z" * 14), (7, "a", "f" * 23 + " " + "e" * 24 + "G" + "0" * 60),
    (8, None, "é€𝒳 token=𝒳 token=abc123def é"), (9, "a", "tok" * 9 + " ſecret=abcdefgh toKen=abcdefgh"), (10, "a", "x" * 50000 + " token=zzzzzz9 " * 300),
    (11, "c", "password=hunter22"), (12, "d", "password=hunter22"), (3, "a", "password=hunter22 and PASSWD : 'abcdef'"), (13, "z", "ghp_" + "aB3" * 13 + " https://me:pw123@host/x eyJhbGciOiJI.eyJzdWIiOiIx.abcDEF123"),
    (14, "z", "-----BEGIN RSA PRIVATE KEY-----\nMIIEabc+/=\nqqqqqqqqqqqqq"), (15, "q", "line secret= 'abcdef "),
]


def frame(spark, rows):
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    return docs.selectExpr("*", "1 as found", "'x' as hashes", "2 as low", "'r' as repository", "4 as m0")


def test_cases(spark):
    got = sorted((tuple(r) for r in secrets.scan(frame(spark, CASES)).collect()), key=str)
    assert got == brute(CASES)
    assert secrets.scan(frame(spark, CASES).limit(0)).count() == 0


def test_redact(spark):
    docs = frame(spark, CASES)
    out = secrets.redact(docs)
    assert out.columns == docs.columns and out.count() == len(CASES)
    text = {r["doc_id"]: r["text"] for r in out.collect()}
    assert text[1] is None and text[2] == ""
    assert text[11] == "password=hunter22"  # three owners hold it
    assert text[8] == "é€𝒳 token=𝒳 <secret> é"
    assert text[3] == "password=hunter22 and <secret>'"
