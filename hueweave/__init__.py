"""Triangle enumeration by randomized vertex colouring, on Spark."""
