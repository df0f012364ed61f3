"""Path language: parser, typing, rewrites and the compiler to DataFrames."""
