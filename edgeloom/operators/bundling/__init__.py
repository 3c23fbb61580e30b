"""Edge bundling: compatibility, the full force-directed bundler, the bundle tree and the incremental bundler."""
