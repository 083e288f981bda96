"""Declared schemas of the tables that the engine passes around."""

from pyspark.sql import types as T

_long = lambda name, null=False: T.StructField(name, T.LongType(), null)
EDGES = T.StructType([_long("src"), _long("dst")])
NODES = T.StructType([_long("node")])
WEIGHTS = T.StructType([_long("u"), _long("v"), _long("weight")])
DEGREES = T.StructType([_long("u"), _long("wdeg"), _long("mdeg")])
COMMUNITIES = T.StructType([_long("community"), _long("node")])
SEEDS = T.StructType([_long("seed"), _long("node"), T.StructField("mass", T.DoubleType(), False)])
CLUSTERS = T.StructType([_long("seed"), _long("node"), T.StructField("rank", T.IntegerType(), False)])
PUSH = T.StructType([_long("seed"), _long("node"), T.StructField("p", T.DoubleType(), False), T.StructField("r", T.DoubleType(), False)])
