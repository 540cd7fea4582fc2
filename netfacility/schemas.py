"""Fixed schemas of the relations."""

from pyspark.sql.types import BooleanType, IntegerType, LongType, StringType, StructField, StructType


def _s(**fields) -> StructType:
    kinds = {"long": LongType(), "int": IntegerType(), "string": StringType(), "boolean": BooleanType()}
    return StructType([StructField(n, kinds[k]) for n, k in fields.items()])


NODES = _s(node="long", x="long", y="long", kind="string", cluster="int")
EDGES = _s(src="long", dst="long", w="long")
CUSTOMERS = _s(cust="long", node="long")
FACILITIES = _s(fac="long", node="long", cap="long")
PAIRS = _s(cust="long", fac="long", dist="long", nn_rank="int")
SELECTION = _s(fac="long", node="long", cap="long", pick_no="int", gain="long", origin="string")
ASSIGNMENT = _s(cust="long", fac="long", dist="long")
TRACE = _s(iter="int", covered="long", uncovered="long", new_pairs="long", rewired="long", pairs_total="long", augmentations="long", match_us="long", cover_us="long")
COMPONENTS = _s(node="long", comp="long")
DUALS = _s(side="string", id="long", p="long")
