"""curvewright: linear orders of multi-attribute records on Spark."""
