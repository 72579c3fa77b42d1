"""gridspan: structure-aware grid layouts, four-phase products and spectral solvers on Spark."""
