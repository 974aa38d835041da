"""Driver-side planning on small catalogs: graph, tree, entities, schema, views."""
