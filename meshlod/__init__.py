"""meshlod: multiresolution terrain meshes as plain Spark tables."""
