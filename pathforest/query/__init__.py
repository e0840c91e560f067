"""Path queries, prefix trees and query generators."""
