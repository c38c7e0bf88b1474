"""Where graphs come from: builders over ordinary tables, generated graphs, edge files."""
