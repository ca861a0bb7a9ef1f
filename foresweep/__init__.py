"""foresweep: iterative graph analytics on Spark with look-ahead over an on-disk block grid."""
