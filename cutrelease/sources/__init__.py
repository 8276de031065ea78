"""Reading tables, trees and streams, writing releases."""
