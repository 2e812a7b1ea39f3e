"""Gap clustering on Spark: group events of many point sensors by the gaps between them."""
