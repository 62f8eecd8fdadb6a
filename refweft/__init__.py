"""refweft: reconciliation of references of several linked classes, on Spark."""
