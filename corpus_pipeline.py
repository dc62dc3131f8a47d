"""A corpus pipeline of five stages over `documents`.

Each stage is (name, function); a function takes (spark, docs, sf_dir), works on all that its
predecessor kept and returns a DataFrame, which is written as Parquet and read again as the next
one's docs. All but the last return the columns of documents.
"""

from __future__ import annotations

from chronoagg.llm import decontaminate, jaccard, mixing, token_files, toxicity
from chronoagg.llm.common import stored
from chronoagg.llm.queries import table, tokenizer_path


def drop_toxic(spark, docs, sf_dir):
    """Documents that the toxicity model rejects go."""
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"))


def drop_near_copies(spark, docs, sf_dir):
    """Of documents linked by five-word shingles at a Jaccard similarity of 0.8, one stays."""
    return jaccard.keep_one(docs, percent=80, k=5, one_an_id=False)


def drop_leaks(spark, docs, sf_dir):
    """Documents that hold ten words in a row of a benchmark text go."""
    return decontaminate.remove_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark, docs, sf_dir):
    """Documents are repeated, or left out, until sources have their target shares."""
    return mixing.mix(docs)


def write_tokens(spark, docs, sf_dir):
    """Token ids go to seekable shards; a row for each document read back from them."""
    return token_files.read_token_digests(spark, token_files.write_token_files(docs, tokenizer_path(), memo=100_000, forget=True))


STAGES = [
    ("toxicity", drop_toxic),
    ("near_copies", drop_near_copies),
    ("decontamination", drop_leaks),
    ("mixing", mix_sources),
    ("token_files", write_tokens),
]

#: The toxicity stage's scores cannot be expressed in SQL.
ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages in order on `documents`."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
