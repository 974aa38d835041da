"""relshape: relational schemas for denormalised records, mined from their values, on Spark."""
