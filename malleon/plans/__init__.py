"""Schema trees and plans of moves."""
