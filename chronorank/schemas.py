"""Schemas of the relations that methods exchange."""

from pyspark.sql.types import DoubleType, IntegerType, LongType, MapType, StringType, StructField, StructType


def _schema(**fields):
    kinds = {"long": LongType(), "int": IntegerType(), "double": DoubleType(), "string": StringType(), "map": MapType(StringType(), StringType())}
    return StructType([StructField(k, kinds[v]) for k, v in fields.items()])


EVENT = _schema(src="long", dst="long", ts="long")
GRID = _schema(win="int", t_lo="long", t_hi="long")
RUN = _schema(src="long", dst="long", win_lo="int", win_hi="int")
RANK = _schema(win="int", v="long", rank="double", iterations="int")
METRIC = _schema(run_id="string", method="string", params="map", metric="string", value="double")
