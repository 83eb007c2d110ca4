"""Training-data operators: text scans, filters, de-duplication, encoding and sharding."""
