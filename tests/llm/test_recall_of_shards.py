import numpy as np
from pyspark.sql import functions as F

from chronopane.llm import multi_index_hash as mih


def test_recall_over_full_shards(spark):
    """A table of which a fiftieth is re-ranked at default parameters, against brute force."""
    table = spark.read.parquet("/root/testdata/check_l/embeddings.parquet").select("vec_id", "embedding").cache()
    p = table.toPandas()
    ids, x = p.vec_id.to_numpy(), np.stack(p.embedding.to_numpy()).astype("f8")
    assert mih.CANDIDATES < 0.02 * len(ids)
    found = {(r["query_id"], r["vec_id"]) for r in mih.search(table, F.col("vec_id") % 500 == 0).collect()}
    hits = total = 0
    for i in np.flatnonzero(ids % 500 == 0):
        d = ((x - x[i]) ** 2).sum(1)
        d[i] = np.inf
        best = np.lexsort((ids, d))[:10]
        total += len(best)
        hits += sum((int(ids[i]), int(ids[j])) in found for j in best)
    assert hits >= 0.97 * total
