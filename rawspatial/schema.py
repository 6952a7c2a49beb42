"""Types of the data model, as DDL."""

POINT = "struct<x:double,y:double>"
RING = f"array<{POINT}>"
PARTS = f"array<array<{RING}>>"
GEOM = f"struct<kind:string,parts:{PARTS}>"
MBR = "struct<xmin:double,ymin:double,xmax:double,ymax:double>"
FEATURE = f"id bigint, off bigint, len bigint, path string, geom {GEOM}, mbr {MBR}, props string"
RAW_BLOCK = "path string, block_id bigint, start bigint, stop bigint, data binary"
KINDS = ("POINT", "MULTIPOINT", "LINESTRING", "MULTILINESTRING", "POLYGON", "MULTIPOLYGON", "GEOMETRYCOLLECTION")
#: Coordinates of the carriers are whole thousandths of a degree.
UNITS_PER_DEGREE = 1000
