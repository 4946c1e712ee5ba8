"""Regular languages: expressions, automata, transducers. Everything here is small and lives on the driver."""
