"""Plans before any DataFrame is built: rewritings of a query's language by view names."""
