"""meshspark: spatial queries on unstructured tetrahedral meshes, as Spark DataFrame plans."""
