"""The queries of the driver contract: every method, variant, measure and workload, with the SQL that checks it."""
