"""Physical operators over binding tables: scans, joins with injectivity, path expansion, filters, graph operators."""
