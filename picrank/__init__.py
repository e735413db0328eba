"""picrank: ranks pictures by how well the spatial relationships among their objects match a query, on Spark."""
