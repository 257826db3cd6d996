"""Set similarity and binary inner-product search on Spark."""
