"""featshard: feature-sharded mini-batch learning on PySpark."""
