import math
from collections import Counter

from rowsense.plans import catalogue


def test_width_classes_of_order_lines(spark, sf):
    """op_recursive reads order lines and counts each width once, the widest included."""
    got = catalogue.queries()["op_recursive"](spark, sf)
    assert any("lineitem" in f for f in got.inputFiles())
    widths = [int(r[0]) for r in spark.read.parquet(f"{sf}/lineitem.parquet").select("l_quantity").collect()]
    n = Counter(int(math.log2(w)) for w in widths)
    want = {(b, k, min(w for w in widths if int(math.log2(w)) == b), max(w for w in widths if int(math.log2(w)) == b)) for b, k in n.items()}
    assert {tuple(r) for r in got.collect()} == want
