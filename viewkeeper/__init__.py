"""viewkeeper: keeps materialized views correct while their base data changes, on Spark."""
