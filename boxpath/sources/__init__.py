"""Where nodes with boxes come from: drawn tables and rendered pages."""
