"""From queries to index lookups and back to pruned scans."""
