"""Where uncertain objects come from: generators, the shared tables, files."""
