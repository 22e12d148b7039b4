"""Roles of conversations that the model was not fitted on."""

from pyspark.sql import functions as F

from icebergcube.llm import chat


def test_roles_of_unseen_conversations(spark):
    talks = spark.read.parquet("/root/testdata/sf0.01/conversations.parquet")
    half = F.pmod(F.xxhash64("conv_id"), F.lit(2))
    fitted, unseen = talks.where(half == 0), talks.where(half == 1)
    got = {(r.conv, r.turn, r.row_key): r for r in chat.parse_transcripts(chat.as_transcripts(unseen), chat.fit(fitted)).collect()}
    right = [(got[(str(r.conv_id), r.turn, r.k)].found_role == r.role, got[(str(r.conv_id), r.turn, r.k)].n_markers == 0) for r in unseen.where("trim(text) <> ''").select("*", F.xxhash64("role", "text").alias("k")).collect() if r.role in chat.ROLES]
    bare = [ok for ok, unmarked in right if unmarked]
    assert len(right) > 200 and sum(ok for ok, _ in right) >= 0.97 * len(right), sum(ok for ok, _ in right) / len(right)
    assert len(bare) > 30 and sum(bare) >= 0.9 * len(bare), sum(bare) / len(bare)
