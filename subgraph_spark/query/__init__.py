"""Query graphs: patterns, parsing, core and forest, nuclei, sampling."""
