"""What the media operator sends: bodies once, and of chunks only those that are shared."""

import random
from collections import Counter

from divsearch.llm import media


def prose(r, n):
    return " ".join("".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(r.randint(2, 9))) for _ in range(n))


def written(spark):
    return sum(e.totalShuffleWrite() for e in spark._jvm.scala.jdk.javaapi.CollectionConverters.asJava(spark._jsc.sc().statusStore().executorList(False)))


def test_shuffle_is_less_than_the_texts(spark, tmp_path):
    r = random.Random(3)
    passage = prose(r, 120)
    texts = [prose(r, 300) + (f" {passage} {prose(r, 60)}" if i % 10 == 0 else "") for i in range(600)]
    spark.createDataFrame([(i, t) for i, t in enumerate([*texts, *texts[:20]])], "doc_id bigint, text string").write.parquet(f"{tmp_path}/docs")
    docs = spark.read.parquet(f"{tmp_path}/docs")
    before = written(spark)
    rows = media.media(docs).collect()
    assert len(rows) == 620 and written(spark) - before < 1.3 * sum(map(len, texts))
    linked = media.links(media.chunk_refs(docs)).collect()
    lenders, borrowers = (Counter(x.digest for x in linked if x.lends == side) for side in (True, False))
    assert set(lenders) == set(borrowers) and set(lenders.values()) == {1} and max(borrowers.values()) >= 59


def test_payloads_that_share_a_source_stay_apart(spark):
    r = random.Random(4)
    passage = prose(r, 120)
    docs = spark.createDataFrame([(i, f"{prose(r, 40 + i)} {passage} {prose(r, 50)}") for i in range(12)] + [(20, None), (21, "")], "doc_id bigint, text string")
    plain = {x.doc_id: x for x in media.media(docs).collect()}
    s = media.Settings()
    linked = media.links(media.chunk_refs(docs)).withColumn("src", media.F.lit(7).cast("long"))
    held = media.bodies(docs, b"").withColumn("src", media.F.lit(7).cast("long"))
    found = {bytes(x.payload_sha256).hex(): x for x in media.reconstruct(held, linked, b"", s).collect()}
    assert set(found) == {x.payload_sha256 for x in plain.values()}
    assert all(bytes(found[x.payload_sha256].media_sha256).hex() == x.media_sha256 for x in plain.values())


def test_borrowed_chunks_come_from_the_store(spark, monkeypatch):
    """A payload that borrows is built from what others lend: without it there is an error."""
    import pytest

    r = random.Random(5)
    passage = prose(r, 120)
    docs = spark.createDataFrame([(i, f"{prose(r, 40 + i)} {passage} {prose(r, 50)}") for i in range(6)], "doc_id bigint, text string")
    linked = media.links(media.chunk_refs(docs)).localCheckpoint()
    held = media.bodies(docs, b"")
    assert media.reconstruct(held, linked, b"").count() == 6
    with pytest.raises(Exception, match="a borrowed chunk is missing"):
        media.reconstruct(held, linked.where("not lends"), b"").collect()
