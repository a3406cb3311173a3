"""op2_telephony stores and decodes the whole PCM: 16 kHz, 16 bits."""

import zlib

from rawsieve.llm import queries, telephony
from tests.conftest import SMALL


def test_whole_pcm(spark):
    texts = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()}
    got = queries.op2_telephony(spark, SMALL).collect()
    assert sorted(r["doc_id"] for r in got) == sorted(texts)
    for r in got:
        payload = texts[r["doc_id"]].encode()
        payload += bytes(-len(payload) % telephony.FRAME or (0 if payload else telephony.FRAME))
        pcm = telephony.from_wav(telephony.pcm_of(telephony.to_wav(payload), 16000, 16))
        assert pcm[1] == 16000 and len(pcm[2]) == 4 * len(payload) and r["payload_bytes"] == len(payload)
        assert r["feature"].endswith(f";pcm={zlib.crc32(pcm[2]):08x}")
